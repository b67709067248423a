"""The polluted relation and its one-level model, in Spark and in SQL: what most registered queries start from."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.bounds import Bounds, error_conf_sql
from ..functions.draws import draw_sql
from ..operators.pollute import WrongValue, pollute, truth
from ..operators.score import findings
from ..operators.tree import Params, induce
from ..sources import NOMINAL, WIDE_SQL, audit_wide

#: The five regions, in the alphabet's order.
REGIONS = ("AFRICA", "AMERICA", "ASIA", "EUROPE", "MIDDLE EAST")
P_WRONG, MIN_CONF = 0.05, 0.8
BOUNDS = Bounds()


def polluted(spark: SparkSession, sf_dir: str, p: float = P_WRONG) -> DataFrame:
    """The relation with wrong region names in a share of its rows, their clean values and the truth."""
    return truth(pollute(audit_wide(spark, sf_dir), [WrongValue("r_name", REGIONS, p)]))


def polluted_sql(p: float = P_WRONG) -> str:
    """CTEs aw and pw (all columns, r_clean, corrupted)."""
    regions = ", ".join(f"'{r}'" for r in REGIONS)
    others = ", ".join(c for c in ("rid", *NOMINAL, "l_shipdate", "l_quantity") if c != "r_name")
    return f"""aw AS {WIDE_SQL},
 pw0 AS (SELECT {others}, r_name AS r_clean, CASE WHEN {draw_sql('rid', 's/0/wrong_value')} < {p}::DOUBLE THEN ([{regions}])[CAST(floor({draw_sql('rid', 'r_name/new')} * 5) + 1 AS BIGINT)] ELSE r_name END AS r_name FROM aw),
 pw AS (SELECT *, r_name <> r_clean AS corrupted FROM pw0)"""


def one_level(dirty: DataFrame, measure: str = "error_conf", max_depth: int = 3) -> DataFrame:
    """Every row with what the tool finds on its region: p, top, n, predicted, ``conf`` and ``flagged``.

    The region's tree is induced from the relation over the other five nominal attributes; nothing tells it
    which of them matters. The SQL counts nations by regions, so both agree only if the tree has found that.
    """
    model = induce(dirty, list(NOMINAL), [], Params(floor=MIN_CONF, max_depth=max_depth), classes=["r_name"])
    found = F.get("findings", F.lit(0))
    rows = findings(dirty, model, measure).withColumn("__found", found).drop("findings")
    names = (("p_obs", "p"), ("p_top", "top"), ("n", "n"), ("predicted", "predicted"), ("conf", "conf"))
    rows = rows.select(*[c for c in rows.columns if c != "__found"], *[F.col(f"__found.{k}").alias(v) for k, v in names])
    return rows.withColumn("flagged", F.col("conf") >= MIN_CONF)


def one_level_sql(measure: str = "error_conf", p: float = P_WRONG) -> str:
    """CTE sc (pw with p, top, n, predicted, conf, flagged), after ``polluted_sql``."""
    formula = {"error_conf": error_conf_sql("top", "p", "n", BOUNDS, duck=True), "one_minus": "1 - p", "top_prob": "CASE WHEN r_name = predicted THEN 0 ELSE top END", "difference": "top - p"}[measure]
    return f"""{polluted_sql(p)},
 cells AS (SELECT n_name, r_name, count(*) AS cell FROM pw GROUP BY ALL),
 leaf AS (SELECT n_name, r_name, cell, sum(cell) OVER w AS n, cell::DOUBLE / sum(cell) OVER w AS p, max(cell) OVER w::DOUBLE / sum(cell) OVER w AS top,
  first_value(r_name) OVER (PARTITION BY n_name ORDER BY cell DESC, r_name) AS predicted FROM cells WINDOW w AS (PARTITION BY n_name)),
 sc0 AS (SELECT pw.*, leaf.n, leaf.p, leaf.top, leaf.predicted FROM pw JOIN leaf USING (n_name, r_name)),
 sc1 AS (SELECT *, {formula} AS conf FROM sc0),
 sc AS (SELECT *, conf >= {MIN_CONF}::DOUBLE AS flagged FROM sc1)"""
