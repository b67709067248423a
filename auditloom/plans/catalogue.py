"""Registered queries of the engine, each with its SQL where SQL can express it."""

from __future__ import annotations

from collections.abc import Callable
from functools import cache, reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.bounds import KINDS, Bounds, error_conf_sql, exact_binomial
from ..functions.draws import draw, draw_sql
from ..functions.registered import register_error_confidence, register_rules
from ..logic.formula import And, Atom, Or, Rule, from_json, negate, to_dnf, to_json
from ..logic.rulegen import check_rules, domains_of, generate_rules
from ..logic.satisfy import Domain, can_add, is_natural_set, satisfiable, satisfiable_exact
from ..operators import alternatives, contingency, evaluate, families, generate, pollute, scrub
from ..operators import score as scoring
from ..operators.tree import Params, induce, rules
from ..sources import NOMINAL, WIDE_SQL, audit_wide, orders_wide, table
from .wide import BOUNDS, MIN_CONF, REGIONS, one_level, one_level_sql, polluted, polluted_sql

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
ATTRS = ("c_mktsegment", "l_returnflag", "n_name", "o_orderstatus", "r_name")


def query(sql: str | None = None):
    def register(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return register


def _r(c, name: str):
    return F.round(c, 6).alias(name)


# ---- rule logic ----

#: Declared formulas and rules over the audited relation, one column of which is emptied for a tenth of the rows.
FORMULAS = {
    "f1": Atom("r_name", "=", "ASIA"), "f2": Atom("r_name", "<>", "ASIA"), "f3": Atom("l_quantity", "<", 10.0), "f4": Atom("l_quantity", ">", 40.0), "f5": Atom("r_name", "isnull"), "f6": Atom("r_name", "isnotnull"),
    "f7": Atom("n_name", "=", "r_name", True), "f8": Atom("o_orderstatus", "<>", "l_returnflag", True), "f9": And(Atom("r_name", "=", "ASIA"), Or(Atom("l_quantity", "<", 10.0), Atom("o_orderstatus", "=", "F"))),
    "f10": Or(And(Atom("r_name", "<>", "ASIA"), Atom("l_quantity", ">", 40.0)), Atom("r_name", "isnull")),
}
RULES = [
    Rule("u1", Atom("r_name", "=", "ASIA"), Atom("l_quantity", "<", 45.0)), Rule("u2", Atom("o_orderstatus", "=", "F"), Or(Atom("r_name", "<>", "EUROPE"), Atom("l_quantity", ">", 5.0))),
    Rule("u3", And(Atom("l_quantity", ">", 20.0), Atom("l_returnflag", "=", "R")), Atom("r_name", "isnotnull")),
]
_HOLES = f"(SELECT * REPLACE (CASE WHEN {draw_sql('rid', 'hole')} < 0.1::DOUBLE THEN NULL ELSE r_name END AS r_name) FROM {WIDE_SQL})"


def _holes(spark: SparkSession, d: str) -> DataFrame:
    return audit_wide(spark, d).withColumn("r_name", F.when(draw(F.col("rid"), "hole") >= 0.1, F.col("r_name")))


def _counted(df: DataFrame, named: dict) -> DataFrame:
    return df.agg(F.array(*[F.struct(F.lit(k).alias("formula_id"), F.sum(F.when(f.column(), 1).otherwise(0)).alias("true_n")) for k, f in named.items()]).alias("x")).select(F.inline("x"))


def _counted_sql(named: dict) -> str:
    return " UNION ALL ".join(f"SELECT '{k}' AS formula_id, count(*) FILTER (WHERE {f.sql()}) AS true_n FROM {_HOLES}" for k, f in named.items())


@query(_counted_sql({k: f for k, f in FORMULAS.items() if isinstance(f, Atom) and not f.relational}))
def a01_atoms_propositional(spark, d):
    return _counted(_holes(spark, d), {k: f for k, f in FORMULAS.items() if isinstance(f, Atom) and not f.relational})


@query(_counted_sql({k: f for k, f in FORMULAS.items() if isinstance(f, Atom) and f.relational}))
def a02_atoms_relational(spark, d):
    return _counted(_holes(spark, d), {k: f for k, f in FORMULAS.items() if isinstance(f, Atom) and f.relational})


@query(_counted_sql({k: f for k, f in FORMULAS.items() if not isinstance(f, Atom)}))
def a03_formula_eval(spark, d):
    return _counted(_holes(spark, d), {k: f for k, f in FORMULAS.items() if not isinstance(f, Atom)})


@query(" UNION ALL ".join(f"SELECT '{r.id}' AS rule_id, count(*) FILTER (WHERE {r.premise.sql()}) AS premise_n, count(*) FILTER (WHERE {r.violated_sql()}) AS violated_n FROM {_HOLES}" for r in RULES))
def a04_rule_violations(spark, d):
    return check_rules(_holes(spark, d), RULES)


@query(" UNION ALL ".join(f"SELECT '{k}' AS formula_id, count(*) FILTER (WHERE {f.sql()}) AS pos_n, count(*) FILTER (WHERE NOT {f.sql()}) AS neg_n, 0::BIGINT AS both_n, 0::BIGINT AS none_n FROM {_HOLES}" for k, f in FORMULAS.items()))
def a05_complement_partition(spark, d):
    n = lambda c: F.sum(F.when(c, 1).otherwise(0))
    rows = []
    for k, f in FORMULAS.items():
        a, b = f.column(), negate(f).column()
        rows.append(F.struct(F.lit(k).alias("formula_id"), n(a).alias("pos_n"), n(b).alias("neg_n"), n(a & b).alias("both_n"), n(~a & ~b).alias("none_n")))
    return _holes(spark, d).agg(F.array(*rows).alias("x")).select(F.inline("x"))


@query(" UNION ALL ".join(f"SELECT '{k}' AS formula_id, 0::BIGINT AS differing_n" for k in FORMULAS))
def a06_dnf_equivalence(spark, d):
    dnf = {k: Or(*(And(*t) for t in to_dnf(f))) for k, f in FORMULAS.items()}
    return _holes(spark, d).agg(F.array(*[F.struct(F.lit(k).alias("formula_id"), F.sum(F.when(f.column() != dnf[k].column(), 1).otherwise(0)).alias("differing_n")) for k, f in FORMULAS.items()]).alias("x")).select(F.inline("x"))


_SMALL = And(Or(Atom("l_linenumber", "=", 1), Atom("l_linenumber", "<", "l_quantity", True)), Atom("l_quantity", "<>", 3.0))
_VALUES = ", ".join(f"(SELECT DISTINCT {c} FROM lineitem WHERE {c} IS NOT NULL UNION ALL SELECT NULL)" for c in ("l_linenumber", "l_quantity"))


@query(f"SELECT 'small' AS formula_id, count(*) AS model_n FROM {_VALUES} WHERE {_SMALL.sql()}")
def a10_domain_enumeration(spark, d):
    """Assignments that satisfy a formula, out of all pairs of the values that two attributes of lineitem have, or null."""
    line = table(spark, d, "lineitem")
    dom = lambda n: line.where(F.col(n).isNotNull()).select(n).distinct().union(spark.range(1).select(F.lit(None).cast(line.schema[n].dataType).alias(n)))
    return dom("l_linenumber").crossJoin(dom("l_quantity")).where(_SMALL.column()).agg(F.count("*").alias("model_n")).select(F.lit("small").alias("formula_id"), "model_n")


DOMAINS = {"n1": Domain(tuple("abc")), "n2": Domain(tuple("abcd")), "n3": Domain(tuple("abcde")), "n4": Domain(tuple("pqrstu")), "n5": Domain(tuple("abcdefgh")), "n6": Domain(tuple("abcdefghijkl")), "dt": Domain(None, 9131, 11687), "x": Domain(None, 0, 100)}


def _order_domains(spark, d) -> dict[str, Domain]:
    """What the attributes of the orders and their customers can be, as the tables have them."""
    return domains_of(orders_wide(spark, d).drop("rid"))


@query()
def a14_natural_set_report(spark, d):
    """Random rules over the orders' attributes: how many, and whether the set is natural; a formula to refute and one to satisfy there."""
    domains = _order_domains(spark, d)
    rs = generate_rules(domains, 40, seed=42)
    clash = And(Atom("r_name", "=", REGIONS[0]), Atom("r_name", "=", REGIONS[1]))
    blind = And(Atom("n_name", "<>", "r_name", True), Atom("r_name", "<>", "c_mktsegment", True))
    rows = [("rules", len(rs)), ("natural", int(is_natural_set(rs, domains))), ("refuted", int(not satisfiable(clash, domains))), ("exact", int(satisfiable_exact(blind, domains)))]
    return spark.createDataFrame(rows, "check string, n long")


# ---- generation and corruption ----


def _start_values(df: DataFrame, key: str, dist) -> DataFrame:
    """One value for every record of a table, drawn by its key; how often each was drawn."""
    return df.select(dist.column(F.col(key), "t").alias("value")).groupBy("value").agg(F.count("*").alias("n"))


@query(f"SELECT v[CAST(floor({draw_sql('o_orderkey', 't')} * len(v)) + 1 AS BIGINT)] AS value, count(*) AS n FROM orders, (SELECT list_sort(list(DISTINCT o_orderpriority)) AS v FROM orders WHERE o_orderpriority IS NOT NULL) GROUP BY ALL")
def b01_uniform(spark, d):
    """A priority for every order, each of those in the table being as likely."""
    orders = table(spark, d, "orders")
    return _start_values(orders, "o_orderkey", generate.fit_uniform(orders, "o_orderpriority"))


@query(f"WITH o AS (SELECT o_orderkey, round(o_totalprice / 1000) AS x FROM orders), f AS (SELECT round(avg(x), 6) AS mu, round(stddev_pop(x), 6) AS sigma, min(x) AS low, max(x) AS high FROM o) SELECT greatest(low, least(high, round(mu + sigma * (sqrt(-2 * ln(1 - {draw_sql('o_orderkey', 't/r')})) * cos(2 * pi() * {draw_sql('o_orderkey', 't/a')}))))) AS value, count(*) AS n FROM o, f GROUP BY ALL")
def b02_normal(spark, d):
    """A price in thousands for every order, with the mean, deviation and range of those in the table."""
    orders = table(spark, d, "orders").select("o_orderkey", F.round(F.col("o_totalprice") / 1000).alias("x"))
    return _start_values(orders, "o_orderkey", generate.fit_normal(orders, "x"))


@query(f"WITH f AS (SELECT round(avg(value), 6) AS mean, floor(min(value)) AS low, ceil(max(value)) AS high FROM events) SELECT least(high, low + floor(-ln(1 - {draw_sql('event_id', 't')}) / (1 / (mean - low)))) AS value, count(*) AS n FROM events, f GROUP BY ALL")
def b03_exponential(spark, d):
    """A whole value for every event, with the mean and range of those in the table."""
    events = table(spark, d, "events")
    return _start_values(events, "event_id", generate.fit_exponential(events, "value"))


def _shares_sql(rows: str, value: str, given: str = "") -> str:
    """Rows (given, value, low, high): the part of [0, 1) in which a draw stands for a value, by its share of the rows."""
    both, over = f"{given}, {value}" if given else value, f"PARTITION BY {given}" if given else ""
    ends = f"sum(k) OVER ({over} ORDER BY {value} ROWS UNBOUNDED PRECEDING)"
    return f"(SELECT {both}, round(({ends} - k)::DOUBLE / sum(k) OVER ({over}), 12) AS low, round({ends}::DOUBLE / sum(k) OVER ({over}), 12) AS high FROM (SELECT {both}, count(*) AS k FROM {rows} WHERE {value} IS NOT NULL GROUP BY ALL))"


@query(f"SELECT o_orderstatus AS value, count(*) AS n FROM (SELECT {draw_sql('o_orderkey', 't')} AS u FROM orders) JOIN {_shares_sql('orders', 'o_orderstatus')} ON u >= low AND u < high GROUP BY ALL")
def b04_categorical(spark, d):
    """A status for every order, each as likely as it is frequent in the table."""
    orders = table(spark, d, "orders")
    return _start_values(orders, "o_orderkey", generate.fit_categorical(orders, "o_orderstatus"))


#: Every order with its customer's region and nation.
_PLACED = "(SELECT o_orderkey AS rid, r_name AS v1, n_name AS v2 FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey)"


def _placed(spark, d) -> DataFrame:
    return orders_wide(spark, d).select("rid", F.col("r_name").alias("v1"), F.col("n_name").alias("v2"))


@query(
    f"SELECT a.v1, b.v2, count(*) AS n FROM (SELECT {draw_sql('rid', 'net/v1')} AS u, {draw_sql('rid', 'net/v2')} AS w FROM {_PLACED}) JOIN {_shares_sql(_PLACED, 'v1')} a ON u >= a.low AND u < a.high JOIN {_shares_sql(_PLACED, 'v2', 'v1')} b ON a.v1 = b.v1 AND w >= b.low AND w < b.high GROUP BY ALL"
)
def b05_network_sample(spark, d):
    """A region and a nation for every order, from a network counted on the orders: the nation depends on the region."""
    placed = _placed(spark, d)
    return generate.fit_net(placed, {"v1": (), "v2": ("v1",)}).sample(placed.select("rid")).groupBy("v1", "v2").agg(F.count("*").alias("n"))


@query(f"SELECT r_name, c_mktsegment AS value, count(*) AS n, round(count(*)::DOUBLE / sum(count(*)) OVER (PARTITION BY r_name), 6) AS p, round(sum(count(*)) OVER (PARTITION BY r_name ORDER BY c_mktsegment)::DOUBLE / sum(count(*)) OVER (PARTITION BY r_name), 6) AS cum_p FROM {WIDE_SQL} GROUP BY r_name, c_mktsegment")
def b06_fit_cpts(spark, d):
    return generate.fit_cpts(audit_wide(spark, d), "c_mktsegment", ("r_name",)).select("r_name", "value", "n", _r("p", "p"), _r("cum_p", "cum_p"))


@cache
def _rules(n: int, seed: int, max_share: float) -> tuple[Rule, ...]:
    return tuple(generate_rules(DOMAINS, n, seed=seed, max_share=max_share))


def generated(spark: SparkSession, n: int = 10_000, n_rules: int = 30, seed: int = 42, max_passes: int = 3, max_share: float = 1.0, choice: str = "drawn", strength: int = 8) -> tuple[DataFrame, list[Rule]]:
    """The base setting's relation: a three-node network, three nominal, a date and a number, adjusted to random rules.

    ``strength``: weight of each parent value's favourite in the network, the other values having 1.
    """
    rs = list(_rules(n_rules, seed, max_share))
    share = lambda vs, k: {v: (strength if i == k % len(vs) else 1) for i, v in enumerate(vs)}
    net = generate.BayesNet({"n1": (), "n2": ("n1",), "n3": ("n2",)}, {"n1": {(): share("abc", 0)}, "n2": {(a,): share("abcd", i) for i, a in enumerate("abc")}, "n3": {(a,): share("abcde", i) for i, a in enumerate("abcd")}})
    dists = {"n4": generate.Uniform(DOMAINS["n4"].values), "n5": generate.Categorical(DOMAINS["n5"].values, (8, 6, 5, 4, 3, 2, 1, 1)), "n6": generate.Uniform(DOMAINS["n6"].values), "dt": generate.Uniform((), 9131, 11687), "x": generate.Normal(50.0, 20.0, 0.0, 100.0)}
    df = generate.start_values(spark, n, dists, [net], seed).withColumn("dt", F.col("dt").cast("double"))
    return generate.repair(df, rs, DOMAINS, max_passes, seed, choice=choice), rs


def _adjusted(spark, d, n_rules: int, max_passes: int, choices: tuple[str, ...] = ("drawn",), max_share: float = 1.0, seed: int = 42) -> tuple[list[DataFrame], list[Rule]]:
    """The orders with their customers' attributes, adjusted to random rules over them in each of the ways named.

    They are dealt by their keys first: a change costs far more than an exchange, and the files may be few.
    """
    df, domains = orders_wide(spark, d), _order_domains(spark, d)
    rs = generate_rules(domains, n_rules, seed=seed, max_share=max_share)
    dealt = df.repartition(2 * spark.sparkContext.defaultParallelism, "rid")
    return [generate.repair(dealt, rs, domains, max_passes, seed, choice=c) for c in choices], rs


@query()
def b08_adjusted_table(spark, d):
    """Violations of each rule among orders that were adjusted fully (0 each)."""
    (df,), rs = _adjusted(spark, d, 15, max_passes=4)
    return check_rules(df.where("residual_violations = 0"), rs)


_P = {"wrong": pollute.WrongValue("r_name", REGIONS, 0.05), "null": pollute.Nullify("o_orderstatus", 0.03), "clamp": pollute.Clamp("l_quantity", 5.0, 40.0, 0.2), "swap": pollute.Swap("n_name", "c_mktsegment", 0.02)}


def _changes(spark, d, name: str, attr: str) -> DataFrame:
    dirty = pollute.pollute(audit_wide(spark, d), [_P[name]])
    return dirty.where("size(log) > 0").groupBy(F.col(f"clean.{attr}").alias("old"), F.col(attr).alias("new")).agg(F.count("*").alias("n"))


@query(f"SELECT r_name AS old, ([{', '.join(repr(r) for r in REGIONS)}])[CAST(floor({draw_sql('rid', 'r_name/new')} * 5) + 1 AS BIGINT)] AS new, count(*) AS n FROM {WIDE_SQL} WHERE {draw_sql('rid', 's/0/wrong_value')} < 0.05::DOUBLE GROUP BY ALL")
def b12_wrong_value(spark, d):
    return _changes(spark, d, "wrong", "r_name")


@query(f"SELECT o_orderstatus AS old, NULL::VARCHAR AS new, count(*) AS n FROM {WIDE_SQL} WHERE {draw_sql('rid', 's/0/nullify')} < 0.03::DOUBLE GROUP BY ALL")
def b13_nullify(spark, d):
    return _changes(spark, d, "null", "o_orderstatus")


@query(f"SELECT l_quantity AS old, least(greatest(l_quantity, 5.0::DOUBLE), 40.0::DOUBLE) AS new, count(*) AS n FROM {WIDE_SQL} WHERE {draw_sql('rid', 's/0/clamp')} < 0.2::DOUBLE GROUP BY ALL")
def b14_clamp(spark, d):
    return _changes(spark, d, "clamp", "l_quantity")


@query(f"SELECT n_name AS old, c_mktsegment AS new, count(*) AS n FROM {WIDE_SQL} WHERE {draw_sql('rid', 's/0/swap')} < 0.02::DOUBLE GROUP BY ALL")
def b15_swap(spark, d):
    return _changes(spark, d, "swap", "n_name")


@query(f"SELECT copies, count(*) AS n FROM (SELECT CASE WHEN {draw_sql('rid', 's/0/delete')} < 0.02::DOUBLE THEN 0 WHEN {draw_sql('rid', 's/0/duplicate')} < 0.03::DOUBLE THEN 2 ELSE 1 END::BIGINT AS copies FROM {WIDE_SQL}) WHERE copies > 0 GROUP BY ALL")
def b16_duplicate_delete(spark, d):
    dirty = pollute.pollute(audit_wide(spark, d), [pollute.Duplicate(0.03, 0.02)])
    return dirty.groupBy("rid").agg(F.count("*").alias("copies")).groupBy("copies").agg(F.count("*").alias("n"))


@query(" UNION ALL ".join(f"SELECT {f}::DOUBLE AS factor, count(*) FILTER (WHERE {draw_sql('rid', 's/0/wrong_value')} < {0.05 * f!r}::DOUBLE) AS fired_n FROM {WIDE_SQL}" for f in (0.5, 1.0, 2.0, 4.0)))
def b17_factor_sweep(spark, d):
    wide, out = audit_wide(spark, d), None
    for f in (0.5, 1.0, 2.0, 4.0):
        one = pollute.pollute(wide, [_P["wrong"]], f).agg(F.sum(F.when(F.size("log") > 0, 1).otherwise(0)).alias("fired_n")).select(F.lit(f).alias("factor"), "fired_n")
        out = one if out is None else out.union(one)
    return out


@query(f"WITH {polluted_sql()} SELECT rid, 'wrong_value' AS polluter, 'r_name' AS attr, r_clean AS old, r_name AS new FROM pw WHERE {draw_sql('rid', 's/0/wrong_value')} < 0.05::DOUBLE")
def b18_log(spark, d):
    return pollute.log(polluted(spark, d)).drop("copy_no")


@query(f"WITH {polluted_sql()} SELECT 'r_name' AS attr, 'changed' AS state, count(*) FILTER (WHERE corrupted) AS n FROM pw")
def b19_truth_diff(spark, d):
    wide = audit_wide(spark, d)
    return pollute.diff(wide, polluted(spark, d), list(NOMINAL)).groupBy("attr", "state").agg(F.count("*").alias("n"))


# ---- induction ----


@query("WITH c AS (SELECT o_totalprice::DOUBLE AS v, count(*) AS n FROM orders GROUP BY ALL), r AS (SELECT v, n, sum(n) OVER (ORDER BY v) AS up, sum(n) OVER () AS t FROM c), b AS (SELECT v, n, least(7, (up - n) * 8 // t)::INTEGER AS bin FROM r) SELECT bin, min(v) AS lo, max(v) AS hi, sum(n)::BIGINT AS n FROM b GROUP BY bin")
def c03_equal_freq_bins(spark, d):
    return contingency.equal_frequency_bins(table(spark, d, "orders"), "o_totalprice", 8)


def _pairs_sql() -> str:
    union = " UNION ALL ".join(f"SELECT '{c}' AS class_attr, '{b}' AS base_attr, {b} AS base_value, {c} AS class_value, count(*) AS n FROM w GROUP BY ALL" for c in ATTRS for b in ATTRS if b != c)
    return f"""w AS {WIDE_SQL}, cells AS ({union}),
 sized AS (SELECT *, sum(n) OVER (PARTITION BY class_attr, base_attr)::DOUBLE AS total, sum(n) OVER (PARTITION BY class_attr, base_attr, base_value)::DOUBLE AS size FROM cells),
 kids AS (SELECT class_attr, base_attr, base_value, size, total, -sum(n / size * log2(n / size)) AS h, max(n) AS best FROM sized GROUP BY ALL),
 split AS (SELECT class_attr, base_attr, sum(size / total * h) AS rest, -sum(size / total * log2(size / total)) AS split_info, max(best) AS best_child FROM kids GROUP BY ALL),
 cls AS (SELECT class_attr, base_attr, class_value, total, sum(n) AS n FROM sized GROUP BY ALL), own AS (SELECT class_attr, base_attr, -sum(n / total * log2(n / total)) AS entropy FROM cls GROUP BY ALL),
 m AS (SELECT class_attr, base_attr, entropy, greatest(0, entropy - rest) AS gain, split_info, CASE WHEN split_info > 1e-12 THEN greatest(0, entropy - rest) / split_info END AS gain_ratio, best_child FROM own JOIN split USING (class_attr, base_attr))"""


def _measures(spark, d) -> DataFrame:
    return contingency.split_measures(contingency.pair_counts(audit_wide(spark, d), list(ATTRS), list(ATTRS)))


@query(f"WITH {_pairs_sql()} SELECT class_attr, base_attr, round(entropy, 6) AS entropy FROM m")
def c04_entropy(spark, d):
    return _measures(spark, d).select("class_attr", "base_attr", _r("entropy", "entropy"))


@query(f"WITH {_pairs_sql()} SELECT class_attr, base_attr, round(gain, 6) AS gain FROM m")
def c05_info_gain(spark, d):
    return _measures(spark, d).select("class_attr", "base_attr", _r("gain", "gain"))


@query(f"WITH {_pairs_sql()} SELECT class_attr, base_attr, round(split_info, 6) AS split_info FROM m")
def c06_split_info(spark, d):
    return _measures(spark, d).select("class_attr", "base_attr", _r("split_info", "split_info"))


@query(f"WITH {_pairs_sql()} SELECT class_attr, base_attr, round(gain_ratio, 6) AS gain_ratio FROM m")
def c07_gain_ratio(spark, d):
    return _measures(spark, d).select("class_attr", "base_attr", _r("gain_ratio", "gain_ratio"))


def _root_sql(criterion: str) -> str:
    return f"WITH {_pairs_sql()}, ranked AS (SELECT *, row_number() OVER (PARTITION BY class_attr ORDER BY round({criterion}, 9) DESC, base_attr) AS place FROM m WHERE best_child >= 25 AND gain_ratio IS NOT NULL AND gain > 1e-9) SELECT class_attr, base_attr, round({criterion}, 6) AS measure, best_child FROM ranked WHERE place = 1"


@query(_root_sql("gain_ratio"))
def c08_root_split(spark, d):
    return contingency.root_splits(_measures(spark, d), 25).select("class_attr", "base_attr", _r("gain_ratio", "measure"), "best_child")


@query(_root_sql("gain"))
def d05_root_split_by_gain(spark, d):
    return contingency.root_splits(_measures(spark, d), 25, "gain").select("class_attr", "base_attr", _r("gain", "measure"), "best_child")


@query(
    "WITH c AS (SELECT p_size::DOUBLE AS v, p_type AS c, count(*) AS n FROM part GROUP BY ALL), g AS (SELECT v, c, coalesce(n, 0) AS n FROM (SELECT DISTINCT v FROM c) CROSS JOIN (SELECT DISTINCT c FROM c) LEFT JOIN c USING (v, c)), s AS (SELECT v, sum(n) OVER (PARTITION BY c ORDER BY v)::DOUBLE AS low, sum(n) OVER (PARTITION BY c)::DOUBLE AS a FROM g), z AS (SELECT v, low, a - low AS high, a, sum(low) OVER (PARTITION BY v) AS l, sum(a - low) OVER (PARTITION BY v) AS h, sum(a) OVER (PARTITION BY v) AS t FROM s) SELECT v AS threshold, round(greatest(0, -sum(CASE WHEN a > 0 THEN a / t * log2(a / t) ELSE 0 END) + l / t * sum(CASE WHEN low > 0 THEN low / l * log2(low / l) ELSE 0 END) + h / t * sum(CASE WHEN high > 0 THEN high / h * log2(high / h) ELSE 0 END)), 6) AS gain FROM z WHERE h > 0 GROUP BY v, l, h, t"
)
def c09_threshold_split(spark, d):
    return contingency.thresholds(table(spark, d, "part"), "p_size", "p_type").select("threshold", _r("gain", "gain"))


@query(f"SELECT r_name AS base_value, c_mktsegment AS class_value, round(count(*) + m * (count(*)::DOUBLE / sum(count(*)) OVER (PARTITION BY c_mktsegment)) * 0 + blank * share, 6) AS weight FROM (SELECT a.*, b.blank, s.share, 0 AS m FROM {_HOLES} a JOIN (SELECT c_mktsegment, count(*) AS blank FROM {_HOLES} WHERE r_name IS NULL GROUP BY ALL) b USING (c_mktsegment) JOIN (SELECT r_name, count(*)::DOUBLE / sum(count(*)) OVER () AS share FROM {_HOLES} WHERE r_name IS NOT NULL GROUP BY ALL) s USING (r_name)) GROUP BY r_name, c_mktsegment, blank, share, m")
def c11_fractional_counts(spark, d):
    """Weights of (branch, class) when records without a base value are spread over the branches by their shares."""
    df = _holes(spark, d)
    share = df.where("r_name is not null").groupBy("r_name").agg(F.count("*").alias("k")).withColumn("share", F.col("k") / F.sum("k").over(W.partitionBy(F.lit(0))))
    shares = F.broadcast(share.agg(F.collect_list(F.struct("r_name", "share")).alias("s")))  # one entry per branch
    spread = F.when(F.col("r_name").isNull(), F.col("s")).otherwise(F.array(F.struct(F.col("r_name"), F.lit(1.0).alias("share"))))
    rows = df.groupBy("r_name", "c_mktsegment").agg(F.count("*").alias("n")).join(shares).select("c_mktsegment", "n", F.explode(spread).alias("b"))
    return rows.groupBy(F.col("b.r_name").alias("base_value"), F.col("c_mktsegment").alias("class_value")).agg(_r(F.sum(F.col("n") * F.col("b.share")), "weight"))


_LEAF = f"WITH {one_level_sql()}"


@query(f"{_LEAF} SELECT rid, predicted FROM sc WHERE r_name <> predicted")
def c13_predict_one_level(spark, d):
    return one_level(polluted(spark, d)).where("r_name <> predicted").select("rid", "predicted")


@query(f"{_LEAF} SELECT n_name, r_name, n::BIGINT AS n, round(p, 6) AS p FROM leaf")
def c14_leaf_distribution(spark, d):
    leaf = alternatives.leaf_table(polluted(spark, d), "r_name", ["n_name"])
    return leaf.select("n_name", F.col("class").alias("r_name"), "n", _r(F.col("cell") / F.col("n"), "p"))


@query(f"{_LEAF} " + " UNION ALL ".join(f"SELECT '{k}' AS kind, n_name, r_name, round({Bounds(k).duck('p', 'n', -1)}, 6) AS lo, round({Bounds(k).duck('p', 'n', 1)}, 6) AS hi FROM leaf" for k in KINDS))
def c15_bounds(spark, d):
    leaf = alternatives.leaf_table(polluted(spark, d), "r_name", ["n_name"]).withColumn("p", F.col("cell") / F.col("n"))
    out = None
    for k in KINDS:
        one = leaf.select(F.lit(k).alias("kind"), "n_name", F.col("class").alias("r_name"), _r(Bounds(k).column("p", "n", -1), "lo"), _r(Bounds(k).column("p", "n", 1), "hi"))
        out = one if out is None else out.union(one)
    return out


@query()
def c15_bounds_exact(spark, d):
    rows = [(k, n, exact_binomial(k, n, -1, 0.95), exact_binomial(k, n, 1, 0.95)) for n in (10, 100, 1000, 16118) for k in (0, 1, n // 2, n - 1, n)]
    return spark.createDataFrame(rows, "k long, n long, lo double, hi double")


@query(f"{_LEAF} SELECT n_name, round({Bounds('wilson', 0.75).duck('1 - top', 'n', 1)}, 6) AS value FROM (SELECT DISTINCT n_name, n, top FROM leaf)")
def c16_pessimistic_error(spark, d):
    leaf = alternatives.leaf_table(polluted(spark, d), "r_name", ["n_name"]).select("n_name", "n", (F.col("top") / F.col("n")).alias("t")).distinct()
    return leaf.select("n_name", _r(Bounds("wilson", 0.75).column("1 - t", "n", 1), "value"))


def _scored(name: str, measure: str):
    @query(f"WITH {one_level_sql(measure)} SELECT rid, round(conf, 6) AS conf FROM sc WHERE conf > 0 AND r_name <> predicted")
    def run(spark, d):
        return one_level(polluted(spark, d), measure).where("conf > 0 and r_name <> predicted").select("rid", _r("conf", "conf"))

    QUERIES[name], ORACLES[name] = QUERIES.pop("run"), ORACLES.pop("run")


_scored("c18_error_conf", "error_conf")
_scored("d01_one_minus", "one_minus")
_scored("d02_top_prob", "top_prob")
_scored("d03_difference", "difference")


@query(f"{_LEAF} SELECT flagged, count(*) AS n, round(max(conf), 6) AS highest FROM sc GROUP BY ALL")
def c21_flags(spark, d):
    return one_level(polluted(spark, d)).groupBy("flagged").agg(F.count("*").alias("n"), _r(F.max("conf"), "highest"))


@query(f"{_LEAF} SELECT rid, round(conf, 6) AS conf, predicted AS proposal FROM sc ORDER BY round(conf, 9) DESC, rid LIMIT 100")
def c22_top_suspects(spark, d):
    return one_level(polluted(spark, d)).orderBy(F.desc(F.round("conf", 9)), "rid").limit(100).select("rid", _r("conf", "conf"), F.col("predicted").alias("proposal"))


@query(f"{_LEAF} SELECT rid, r_name AS observed, predicted AS proposed FROM sc WHERE flagged")
def c23_corrections(spark, d):
    return one_level(polluted(spark, d)).where("flagged").select("rid", F.col("r_name").alias("observed"), F.col("predicted").alias("proposed"))


_EXP = f"{_LEAF}, ec AS (SELECT n_name, cell, n, CASE WHEN p >= top THEN 0 ELSE greatest(0, {BOUNDS.duck('top', 'n', -1)} - {BOUNDS.duck('p', 'n', 1)}) END AS conf, p FROM leaf)"


@query(f"{_EXP} SELECT n_name, round(sum(p * conf), 6) AS printed, round(sum(CASE WHEN conf >= 0.8 THEN p * conf ELSE 0 END), 6) AS floored FROM ec GROUP BY n_name")
def c26_expected_conf(spark, d):
    leaf = alternatives.leaf_table(polluted(spark, d), "r_name", ["n_name"]).withColumn("p", F.col("cell") / F.col("n")).withColumn("t", F.col("top") / F.col("n"))
    conf = F.when(F.col("p") >= F.col("t"), 0.0).otherwise(F.greatest(F.lit(0.0), BOUNDS.column("t", "n", -1) - BOUNDS.column("p", "n", 1)))
    return leaf.withColumn("c", conf).groupBy("n_name").agg(_r(F.sum(F.col("p") * F.col("c")), "printed"), _r(F.sum(F.when(F.col("c") >= 0.8, F.col("p") * F.col("c")).otherwise(0.0)), "floored"))


def model_of(dirty: DataFrame, **params):
    return induce(dirty, list(NOMINAL), [], Params(floor=MIN_CONF, **params))


@query(f"{_LEAF} SELECT 'r_name' AS class_attr, 'n_name = ' || n_name AS rule, any_value(n)::DOUBLE AS n, any_value(predicted) AS predicted FROM leaf GROUP BY n_name")
def c28_rules(spark, d):
    """The full induction finds nation -> region and nothing else; its rules equal the leaves counted in SQL."""
    rows = [(r["class_attr"], r["rule"], r["n"], r["predicted"]) for r in rules(model_of(polluted(spark, d)))]
    return spark.createDataFrame(rows, "class_attr string, rule string, n double, predicted string")


@query(f"{_LEAF} SELECT 'n_name = ' || n_name AS rule, any_value(n)::DOUBLE AS n, any_value(predicted) AS predicted FROM leaf GROUP BY n_name")
def g_rules_about(spark, d):
    """What the table function says about the region."""
    register_rules(spark, model_of(polluted(spark, d)))
    return spark.sql("SELECT rule, n, predicted FROM audit_rules_about('r_name')")


@query(f"{_LEAF} SELECT n_name, r_name, round({error_conf_sql('top', 'p', 'n', BOUNDS, duck=True)}, 6) AS conf FROM leaf")
def g_sql_confidence(spark, d):
    """The registered function over the leaves of nation -> region."""
    register_error_confidence(spark, BOUNDS)
    leaf = alternatives.leaf_table(polluted(spark, d), "r_name", ["n_name"])
    return leaf.select("n_name", F.col("class").alias("r_name"), _r(F.expr("error_confidence(top / n, cell / n, n)"), "conf"))


@query(f"{_LEAF} SELECT rid, round(conf, 6) AS conf, 'r_name' AS worst_attr, predicted AS proposal FROM sc WHERE flagged")
def c19_record_conf(spark, d):
    """All trees induced and combined; flagged records, their worst attribute and proposal."""
    dirty = polluted(spark, d)
    return scoring.flag(scoring.score(dirty, model_of(dirty))).where("flagged").select("rid", _r("conf", "conf"), "worst_attr", "proposal")


@query(f"{_LEAF} SELECT rid, 'r_name' AS attr, r_name AS observed, predicted, round(top, 6) AS p_top, round(p, 6) AS p_obs, n::DOUBLE AS n FROM sc WHERE flagged")
def c24_findings(spark, d):
    dirty = polluted(spark, d)
    return scoring.explain(scoring.score(dirty, model_of(dirty))).select("rid", "attr", "observed", "predicted", _r("p_top", "p_top"), _r("p_obs", "p_obs"), "n")


@query(f"SELECT count(*) AS n, count(*) FILTER (WHERE r_name IS NULL) AS missing, count(*) FILTER (WHERE r_name IS NULL) AS filled, count(*) FILTER (WHERE r_name IS NULL) AS right_n FROM {_HOLES}")
def c38_complete(spark, d):
    whole = audit_wide(spark, d).withColumn("truth", F.col("r_name"))
    holed = whole.withColumn("r_name", F.when(draw(F.col("rid"), "hole") >= 0.1, F.col("r_name")))
    done = scoring.complete(holed.withColumn("was", F.col("r_name")), model_of(holed, prune="min_inst", max_depth=1))
    n = lambda c: F.sum(F.when(c, 1).otherwise(0))
    return done.agg(F.count("*").alias("n"), n(F.col("was").isNull()).alias("missing"), n(F.col("was").isNull() & F.col("r_name").isNotNull()).alias("filled"), n(F.col("was").isNull() & (F.col("r_name") == F.col("truth"))).alias("right_n"))


@query(f"{_LEAF} SELECT count(*) FILTER (WHERE flagged AND NOT {draw_sql('rid', 'expert')} < 0.5::DOUBLE) AS kept_n, count(*) FILTER (WHERE flagged AND {draw_sql('rid', 'expert')} < 0.5::DOUBLE) AS rejected_n FROM sc")
def c39_decisions(spark, d):
    s = one_level(polluted(spark, d)).withColumn("worst_attr", F.lit("r_name"))
    told = s.where(F.col("flagged") & (draw(F.col("rid"), "expert") < 0.5)).select("rid", F.lit("r_name").alias("attr"), F.lit("reject").alias("decision"))
    r = scoring.apply_decisions(s, told)
    return r.agg(F.sum(F.when(F.col("conf") >= MIN_CONF, 1).otherwise(0)).alias("kept_n"), F.sum(F.when(F.col("decision") == "reject", 1).otherwise(0)).alias("rejected_n"))


_HALF = f"{draw_sql('rid', 'half')} < 0.5::DOUBLE"


@query(f"WITH {polluted_sql()}, cells AS (SELECT n_name, r_name, count(*) AS cell FROM pw WHERE {_HALF} GROUP BY ALL), l AS (SELECT n_name, arg_max(r_name, cell) AS predicted FROM cells GROUP BY n_name) SELECT count(*) AS n, count(*) FILTER (WHERE r_name <> predicted) AS unlike_n FROM pw JOIN l USING (n_name) WHERE NOT {_HALF}")
def c36_split_train_audit(spark, d):
    dirty = polluted(spark, d)
    half = draw(F.col("rid"), "half") < 0.5
    m = model_of(dirty.where(half), useful="potential")
    s = scoring.score(dirty.where(~half), m)
    return s.agg(F.count("*").alias("n"), F.sum(F.when(F.exists("findings", lambda f: (f["attr"] == "r_name") & (f["observed"] != f["predicted"])), 1).otherwise(0)).alias("unlike_n"))


# ---- alternatives ----


@query(f"WITH {_pairs_sql()}, k AS (SELECT class_attr, base_attr, sum(best) AS r, sum(size) AS n FROM kids GROUP BY ALL), z AS (SELECT *, row_number() OVER (PARTITION BY class_attr ORDER BY r DESC, base_attr) AS place FROM k) SELECT class_attr, base_attr, r::BIGINT AS right_n, n::BIGINT AS n FROM z WHERE place = 1")
def c33_one_attribute_rules(spark, d):
    return alternatives.one_attribute_rules(audit_wide(spark, d), list(ATTRS), list(ATTRS)).withColumnRenamed("right", "right_n")


@query("SELECT count(*) AS n, round(regr_slope(p_retailprice::DOUBLE, (p_partkey % 1000)::DOUBLE), 6) AS slope, round(regr_intercept(p_retailprice::DOUBLE, (p_partkey % 1000)::DOUBLE), 6) AS intercept FROM part")
def c34_regression(spark, d):
    return alternatives.linear_regression(table(spark, d, "part").withColumn("k", F.col("p_partkey") % 1000), "k", "p_retailprice").drop("residual")


@query(f"SELECT r_name AS class, count(*) AS n, round(count(*)::DOUBLE / sum(count(*)) OVER (), 6) AS p FROM {WIDE_SQL} GROUP BY r_name")
def c35_prior(spark, d):
    return alternatives.leaf_table(audit_wide(spark, d), "r_name").select("class", F.col("cell").alias("n"), _r(F.col("cell") / F.col("n"), "p"))


_BAYES = "log_of(cn::DOUBLE / t) + " + " + ".join(f"log_of((coalesce(k{i}, 0) + 1)::DOUBLE / (cn + v{i}))" for i in (1, 2))


@query(
    f"WITH {polluted_sql()}, pr AS (SELECT r_name AS class, count(*) AS cn, sum(count(*)) OVER () AS t FROM pw GROUP BY 1), k1 AS (SELECT r_name AS class, n_name, count(*) AS k1 FROM pw GROUP BY ALL), k2 AS (SELECT r_name AS class, c_mktsegment, count(*) AS k2 FROM pw GROUP BY ALL), "
    "v AS (SELECT count(DISTINCT n_name) AS v1, count(DISTINCT c_mktsegment) AS v2 FROM pw), cells AS (SELECT n_name, c_mktsegment, r_name, r_clean, count(*) AS m FROM pw GROUP BY ALL), "
    f"lp AS (SELECT n_name, c_mktsegment, class, round({_BAYES.replace('log_of', 'ln')}, 9) AS lp, {_BAYES.replace('log_of', 'ln')} AS raw FROM (SELECT DISTINCT n_name, c_mktsegment FROM pw) CROSS JOIN pr CROSS JOIN v LEFT JOIN k1 USING (class, n_name) LEFT JOIN k2 USING (class, c_mktsegment)), "
    "best AS (SELECT n_name, c_mktsegment, arg_max(class, (lp, class)) AS predicted, exp(max(lp)) / sum(exp(raw)) AS share FROM lp GROUP BY ALL) "
    "SELECT predicted, sum(m)::BIGINT AS n, coalesce(sum(m) FILTER (WHERE r_name = predicted), 0)::BIGINT AS alike_n, coalesce(sum(m) FILTER (WHERE r_clean = predicted), 0)::BIGINT AS predicted_clean_n, round(sum(m * round(share, 6)) / sum(m), 4) AS mean_share FROM cells JOIN best USING (n_name, c_mktsegment) GROUP BY predicted"
)
def c31_naive_bayes(spark, d):
    """Per predicted region: records, how many say or said so, and the mean posterior."""
    dirty = polluted(spark, d)
    nb = alternatives.naive_bayes(dirty, "r_name", ["n_name", "c_mktsegment"]).join(dirty.select("rid", F.col("clean.r_name").alias("truth")), "rid")
    n = lambda c: F.sum(F.when(c, 1).otherwise(0))
    return nb.groupBy("predicted").agg(F.count("*").alias("n"), n(F.col("observed") == F.col("predicted")).alias("alike_n"), n(F.col("truth") == F.col("predicted")).alias("predicted_clean_n"), F.round(F.avg("share"), 4).alias("mean_share"))


_FAMILY_BASES = ["n_name", "c_mktsegment"]
_BAYES_SHARES = (
    "pr AS (SELECT r_name AS class, count(*) AS cn, sum(count(*)) OVER () AS t FROM pw GROUP BY 1), k1 AS (SELECT r_name AS class, n_name, count(*) AS k1 FROM pw GROUP BY ALL), k2 AS (SELECT r_name AS class, c_mktsegment, count(*) AS k2 FROM pw GROUP BY ALL), "
    "v AS (SELECT count(DISTINCT n_name) AS v1, count(DISTINCT c_mktsegment) AS v2 FROM pw), "
    f"lp AS (SELECT n_name, c_mktsegment, class, t, {_BAYES.replace('log_of', 'ln')} AS lp FROM (SELECT DISTINCT n_name, c_mktsegment FROM pw) CROSS JOIN pr CROSS JOIN v LEFT JOIN k1 USING (class, n_name) LEFT JOIN k2 USING (class, c_mktsegment)), "
    "post AS (SELECT n_name, c_mktsegment, class, t AS n, exp(lp) / sum(exp(lp)) OVER (PARTITION BY n_name, c_mktsegment) AS p FROM lp), "
    "nb AS (SELECT n_name, c_mktsegment, class AS r_name, n, p, max(p) OVER (PARTITION BY n_name, c_mktsegment) AS top FROM post), "
    "pri AS (SELECT class AS r_name, t AS n, cn::DOUBLE / t AS p, max(cn) OVER ()::DOUBLE / t AS top FROM pr)"
)


def _family_sql(name: str, rows: str) -> str:
    conf = error_conf_sql("top", "p", "n", BOUNDS, duck=True)
    return f"SELECT '{name}' AS family, {_MATRIX}, round(max(conf), 6) AS highest FROM (SELECT *, conf >= {MIN_CONF}::DOUBLE AS flagged FROM (SELECT corrupted, {conf} AS conf FROM {rows}))"


def _families(dirty: DataFrame, found: list[families.Dependency]) -> DataFrame:
    """One row for each model: its detection matrix and the highest error confidence."""
    out = []
    for f in found:
        s = scoring.flag(families.audit_with(dirty, [f]))
        out.append(evaluate.detection_matrix(s.withColumn("family", F.lit(f.family)), ("family",)).join(s.agg(_r(F.max("conf"), "highest"))))
    return reduce(DataFrame.union, out)


@query()
def c32_neighbours(spark, d):
    """Every record is asked, against all others."""
    wide = audit_wide(spark, d)
    return alternatives.neighbours(wide, wide, "r_name", ["n_name", "c_mktsegment", "o_orderstatus", "o_orderpriority", "l_returnflag"])


@query(f"WITH {_pairs_sql()} SELECT base_attr, base_value, class_attr, class_value, n, round(n / size, 6) AS conf FROM sized WHERE n >= 100 AND n / size >= 0.9")
def d04_association_rules(spark, d):
    return alternatives.association_rules(audit_wide(spark, d), list(ATTRS), 100, 0.9).withColumn("conf", F.round("conf", 6))


@query(f"{_LEAF} SELECT rid, round(top, 6) AS score FROM sc WHERE r_name <> predicted AND top >= 0.9")
def d04_rule_sum(spark, d):
    dirty = polluted(spark, d)
    mined = alternatives.association_rules(dirty, ["n_name", "r_name"], 100, 0.9)
    return alternatives.rule_sum_score(dirty, mined, ["n_name", "r_name"]).drop("violated")


@query("SELECT n_nationkey FROM nation WHERE n_name NOT IN (SELECT DISTINCT 'NATION_' || (i * 2) FROM (SELECT unnest(range(13)) AS i))")
def d10_scrub_dictionary(spark, d):
    words = spark.range(13).select(F.concat(F.lit("NATION_"), (F.col("id") * 2).cast("string")).alias("w"))
    return scrub.dictionary_check(table(spark, d, "nation"), "n_name", words, "w").select("n_nationkey")


@query("SELECT l_orderkey, l_linenumber::BIGINT AS l_linenumber, count(*) AS n FROM lineitem GROUP BY ALL HAVING count(*) > 1")
def d10_scrub_duplicates(spark, d):
    return scrub.exact_duplicates(table(spark, d, "lineitem").withColumn("l_linenumber", F.col("l_linenumber").cast("long")), ["l_orderkey", "l_linenumber"])


@query("SELECT count(*) AS n FROM events WHERE user_id NOT IN (SELECT c_custkey FROM customer)")
def d10_scrub_foreign_keys(spark, d):
    return scrub.foreign_key_check(table(spark, d, "events"), "user_id", table(spark, d, "customer"), "c_custkey").agg(F.count("*").alias("n"))


@query(f"WITH {polluted_sql()} SELECT n_name, count(DISTINCT r_name) AS values FROM pw GROUP BY ALL HAVING count(DISTINCT r_name) > 1")
def d10_scrub_dependency(spark, d):
    return scrub.functional_dependency(polluted(spark, d), ["n_name"], "r_name")


# ---- measures ----

_MATRIX = "count(*) FILTER (WHERE corrupted AND flagged) AS tp, count(*) FILTER (WHERE corrupted AND NOT flagged) AS fn, count(*) FILTER (WHERE NOT corrupted AND flagged) AS fp, count(*) FILTER (WHERE NOT corrupted AND NOT flagged) AS tn"
_RATES = "round(tp::DOUBLE / nullif(tp + fn, 0), 6) AS sensitivity, round(tn::DOUBLE / nullif(tn + fp, 0), 6) AS specificity, round(tp::DOUBLE / nullif(tp + fp, 0), 6) AS precision, round(tp::DOUBLE / nullif(tp + fn, 0), 6) AS recall, round(2 * tp::DOUBLE / nullif(2 * tp + fp + fn, 0), 6) AS f1, round((tp + fn)::DOUBLE / (tp + fn + fp + tn), 6) AS prevalence, round((tp + tn)::DOUBLE / (tp + fn + fp + tn), 6) AS accuracy"


@query(f"{_LEAF} SELECT *, {_RATES} FROM (SELECT {_MATRIX} FROM sc)")
def e01_detection(spark, d):
    return evaluate.rates(evaluate.detection_matrix(one_level(polluted(spark, d))))


@query(f"{_LEAF}, f AS (SELECT r_name = r_clean AS was, CASE WHEN flagged THEN predicted ELSE r_name END = r_clean AS now FROM sc) SELECT a, b, c, d, round((c - b)::DOUBLE / nullif(c + d, 0), 6) AS gain FROM (SELECT count(*) FILTER (WHERE was AND now) AS a, count(*) FILTER (WHERE was AND NOT now) AS b, count(*) FILTER (WHERE NOT was AND now) AS c, count(*) FILTER (WHERE NOT was AND NOT now) AS d FROM f)")
def e05_correction(spark, d):
    s = one_level(polluted(spark, d))
    fixed = F.when(F.col("flagged"), F.col("predicted")).otherwise(F.col("r_name"))
    return evaluate.correction_matrix(s, F.col("r_name") == F.col("clean.r_name"), fixed == F.col("clean.r_name"))


@query(f"{_LEAF} SELECT c_mktsegment, {_MATRIX} FROM sc GROUP BY c_mktsegment")
def e08_by_segment(spark, d):
    return evaluate.detection_matrix(one_level(polluted(spark, d)), ("c_mktsegment",))


@query(f"{_LEAF}, c AS (SELECT floor(least(conf, 0.999999999) * 20) AS step, count(*) FILTER (WHERE corrupted) AS bad, count(*) FILTER (WHERE NOT corrupted) AS good FROM sc GROUP BY ALL) SELECT step / 20 AS threshold, round(sum(bad) OVER w::DOUBLE / sum(bad) OVER (), 6) AS sensitivity, round(1 - sum(good) OVER w::DOUBLE / sum(good) OVER (), 6) AS specificity FROM c WINDOW w AS (ORDER BY step DESC)")
def e08_roc(spark, d):
    return evaluate.roc(one_level(polluted(spark, d)))


@query(f"{_LEAF} SELECT count(*) FILTER (WHERE flagged) AS flagged_n, round(avg(flagged::INT), 6) AS share FROM sc")
def e10_flag_share(spark, d):
    return one_level(polluted(spark, d)).agg(F.sum(F.col("flagged").cast("long")).alias("flagged_n"), _r(F.avg(F.col("flagged").cast("double")), "share"))


@query(f"{_LEAF} SELECT count(*) AS n, count(*) FILTER (WHERE corrupted) AS hits FROM (SELECT * FROM sc ORDER BY round(conf, 9) DESC, rid LIMIT 500)")
def e12_precision_at(spark, d):
    return evaluate.precision_at(one_level(polluted(spark, d)).withColumn("conf", F.round("conf", 9)), 500)


@query(f"{_LEAF} SELECT round(1 - avg(flagged::INT), 6) AS consistency, 1.0::DOUBLE AS completeness, count(*) AS n, max(l_shipdate) AS latest FROM sc")
def e13_quality_profile(spark, d):
    return evaluate.quality_profile(one_level(polluted(spark, d)), list(NOMINAL), "l_shipdate")


@query(f"{_LEAF}, {_BAYES_SHARES} " + " UNION ALL ".join(_family_sql(k, v) for k, v in (("prior", "pw JOIN pri USING (r_name)"), ("one_rule", "(SELECT corrupted, n, p, top FROM sc)"), ("naive_bayes", "pw JOIN nb USING (n_name, c_mktsegment, r_name)"))))
def c20_any_classifier(spark, d):
    """The region audited by models that aren't trees: whatever tells shares and a size gets error confidences."""
    dirty = polluted(spark, d)
    return _families(dirty, [families.prior(dirty, "r_name"), families.one_rule(dirty, "r_name", [a for a in ATTRS if a != "r_name"]), families.naive_bayes(dirty, "r_name", _FAMILY_BASES)])


@query()
def d09_families(spark, d):
    """All families on one setting: sensitivity, specificity and the highest confidence, the tree beside the others."""
    dirty = polluted(spark, d).select("rid", "corrupted", *NOMINAL).persist()
    found = [families.prior(dirty, "r_name"), families.one_rule(dirty, "r_name", _FAMILY_BASES), families.naive_bayes(dirty, "r_name", _FAMILY_BASES), families.nearest(dirty, "r_name", _FAMILY_BASES)]
    tree = one_level(dirty).withColumn("family", F.lit("tree"))
    rows = evaluate.detection_matrix(tree, ("family",)).join(tree.agg(_r(F.max("conf"), "highest"))).union(_families(dirty, found))
    return evaluate.rates(rows.select("tp", "fn", "fp", "tn", "family", "highest")).select("family", "highest", "tp", "fn", "fp", "tn", "sensitivity", "specificity")


@query("SELECT 'regression' AS family, 0::BIGINT AS flagged_n, count(*) AS n FROM part")
def c34_regression_conf(spark, d):
    """A price that follows its key exactly: the fit explains every bin, so nothing is flagged."""
    part = table(spark, d, "part").select("p_partkey", (F.col("p_partkey") % 1000).cast("double").alias("k"), "p_retailprice")
    s = scoring.flag(families.audit_with(part, [families.regression(part, "p_retailprice", ["k"])]))
    return s.agg(F.lit("regression").alias("family"), F.sum(F.col("flagged").cast("long")).alias("flagged_n"), F.count("*").alias("n"))


# ---- workloads ----


def _sweep(name: str, settings: list[float], sql_of):
    @query(" UNION ALL ".join(f"(WITH {sql_of(x)} SELECT {x}::DOUBLE AS setting, round(tp::DOUBLE / nullif(tp + fn, 0), 6) AS sensitivity, round(tn::DOUBLE / nullif(tn + fp, 0), 6) AS specificity FROM (SELECT {_MATRIX} FROM sc))" for x in settings))
    def run(spark, d):
        out = None
        for x in settings:
            m = evaluate.rates(evaluate.detection_matrix(one_level(polluted(spark, d, 0.05 * x), max_depth=1))).select(F.lit(float(x)).alias("setting"), "sensitivity", "specificity")
            out = m if out is None else out.union(m)
        return out

    QUERIES[name], ORACLES[name] = QUERIES.pop("run"), ORACLES.pop("run")


_sweep("w03_pollution", [0.5, 1.0, 2.0, 3.0, 4.0, 5.0], lambda x: one_level_sql(p=0.05 * x))


def base_run(spark: SparkSession, n: int, n_rules: int, factor: float, seed: int = 42) -> DataFrame:
    """One setting of the synthetic experiments: generate, pollute, induce, score, correct, measure. One row, worked out at once."""
    clean, _ = generated(spark, n, n_rules, seed, max_passes=4, max_share=0.2, choice="least_broken", strength=3)
    nominal = ["n1", "n2", "n3", "n4", "n5", "n6"]
    polluters = [pollute.WrongValue("n2", DOMAINS["n2"].values, 0.02), pollute.WrongValue("n3", DOMAINS["n3"].values, 0.02), pollute.Nullify("n4", 0.01), pollute.Clamp("x", 20.0, 80.0, 0.02), pollute.Swap("n1", "n2", 0.01), pollute.Duplicate(0.005, 0.005)]
    dirty = pollute.truth(pollute.pollute(clean.drop("residual_violations"), polluters, factor)).persist()
    m = induce(dirty, nominal, ["dt", "x"], Params(floor=MIN_CONF, max_depth=2, min_better=1e-4))
    scored = scoring.flag(scoring.score(dirty, m)).persist()
    now = F.struct(*[f"`{f.name}`" for f in dirty.schema["clean"].dataType.fields])
    def gain_of(mended: DataFrame, name: str) -> DataFrame:
        kept = mended.select((F.size("changed") == 0).alias("was"), now.eqNullSafe(F.col("clean")).alias("is"))
        return evaluate.correction_matrix(kept, F.col("was"), F.col("is")).select(F.col("gain").alias(name))

    row = evaluate.rates(evaluate.detection_matrix(scored)).join(gain_of(scoring.correct(scored, m), "gain")).join(gain_of(scoring.correct_jointly(scored, m), "joint_gain"))
    row = row.select(F.lit(n).alias("records"), F.lit(n_rules).alias("rules"), F.lit(float(factor)).alias("factor"), "tp", "fn", "fp", "tn", "sensitivity", "specificity", "gain", "joint_gain")
    out = spark.createDataFrame(row.collect(), row.schema)
    scored.unpersist()
    dirty.unpersist()
    return out


_RUNS: dict[tuple, tuple] = {}


def _series(spark, settings: list[tuple[int, int, float]]) -> DataFrame:
    """One row per setting; a setting that several sweeps share is run once in a process (it depends on no input)."""
    for s in settings:
        if s not in _RUNS:
            one = base_run(spark, *s)
            _RUNS[s] = (one.schema, one.collect())
    return reduce(DataFrame.union, [spark.createDataFrame(_RUNS[s][1], _RUNS[s][0]) for s in settings])


@query()
def w01_records(spark, d):
    return _series(spark, [(n, 100, 1.0) for n in (1_000, 4_000, 10_000)])


@query()
def w02_rules(spark, d):
    return _series(spark, [(10_000, r, 1.0) for r in (0, 25, 100)])


@query()
def w03_factor(spark, d):
    """The synthetic form of the pollution sweep."""
    return _series(spark, [(10_000, 100, x) for x in (1.0, 3.0, 5.0)])


@query()
def w04_correction_follows(spark, d):
    """Correlation of the correction gain with sensitivity over settings, and the least specificity among them."""
    rows = _series(spark, [(1_000, 100, 1.0), (4_000, 100, 1.0), (10_000, 100, 1.0), (10_000, 0, 1.0), (10_000, 25, 1.0), (10_000, 100, 3.0), (10_000, 100, 5.0)])
    return rows.agg(F.count("*").alias("settings"), _r(F.corr("sensitivity", "gain"), "correlation"), _r(F.corr("sensitivity", "joint_gain"), "joint_correlation"), F.min("specificity").alias("least_specificity"))


@query(f"WITH {one_level_sql(p=0.01)} SELECT rid, round(conf, 6) AS conf, predicted AS proposal, corrupted FROM sc ORDER BY round(conf, 9) DESC, rid LIMIT 200")
def w05_ranked_suspects(spark, d):
    return one_level(polluted(spark, d, 0.01)).orderBy(F.desc(F.round("conf", 9)), "rid").limit(200).select("rid", _r("conf", "conf"), F.col("predicted").alias("proposal"), "corrupted")


@query(f"WITH aw AS {WIDE_SQL}, one AS (SELECT min(rid) AS rid FROM aw) SELECT rid, n_name, CASE WHEN r_name = 'ASIA' THEN 'EUROPE' ELSE 'ASIA' END AS r_name, 1::BIGINT AS place FROM aw JOIN one USING (rid)")
def w06_single_premise(spark, d):
    """One planted deviation from nation -> region must rank first."""
    wide = audit_wide(spark, d)
    one = F.broadcast(wide.agg(F.min("rid").alias("rid")).withColumn("hit", F.lit(True)))
    planted = wide.join(one, "rid", "left").withColumn("r_name", F.when(F.col("hit"), F.when(F.col("r_name") == "ASIA", "EUROPE").otherwise("ASIA")).otherwise(F.col("r_name"))).drop("hit")
    return scoring.suspects(scoring.score(planted, model_of(planted, min_better=0.0)), 1).select("rid", "n_name", "r_name", F.lit(1).cast("long").alias("place"))


@query("SELECT 'lineitem' AS control, 0::BIGINT AS flagged_n UNION ALL SELECT 'part', 0 UNION ALL SELECT 'events', 0")
def w08_controls(spark, d):
    """Tables without dependencies: nothing may be flagged."""
    out = None
    for name, attrs in (("lineitem", ["l_returnflag", "l_linestatus", "l_linenumber"]), ("part", ["p_brand", "p_type"]), ("events", ["event_type", "hour"])):
        df = table(spark, d, name)
        df = df.withColumn("hour", F.hour("ts")) if name == "events" else df
        df = df.select(*attrs)
        m = induce(df, attrs, [], Params(floor=MIN_CONF))
        one = scoring.flag(scoring.score(df, m)).agg(F.sum(F.col("flagged").cast("long")).alias("flagged_n")).select(F.lit(name).alias("control"), "flagged_n")
        out = one if out is None else out.union(one)
    return out


@query("SELECT turn % 2 AS odd, role, count(*) AS n, round(count(*)::DOUBLE / sum(count(*)) OVER (PARTITION BY turn % 2), 6) AS p FROM conversations GROUP BY turn % 2, role")
def w09_soft_dependency(spark, d):
    df = table(spark, d, "conversations").select((F.col("turn") % 2).alias("odd"), "role")
    return alternatives.leaf_table(df, "role", ["odd"]).select("odd", F.col("class").alias("role"), F.col("cell").alias("n"), _r(F.col("cell") / F.col("n"), "p"))


# ---- surrounding operators ----


@query("SELECT r_name, n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)")
def o_agg_rollup(spark, d):
    places = F.broadcast(table(spark, d, "nation").join(table(spark, d, "region"), F.col("n_regionkey") == F.col("r_regionkey")))
    return table(spark, d, "customer").join(places, F.col("c_nationkey") == F.col("n_nationkey")).rollup("r_name", "n_name").agg(F.count("*").alias("n"))


@query(f"{_LEAF} SELECT c_mktsegment, o_orderstatus, count(*) FILTER (WHERE flagged) AS flags FROM sc GROUP BY CUBE (c_mktsegment, o_orderstatus)")
def o_agg_cube(spark, d):
    return one_level(polluted(spark, d)).cube("c_mktsegment", "o_orderstatus").agg(F.sum(F.col("flagged").cast("long")).alias("flags"))


@query("SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders)")
def o_join_anti(spark, d):
    return table(spark, d, "customer").join(table(spark, d, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey")


@query("SELECT event_id, prev FROM (SELECT event_id, lag(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS prev FROM events)")
def o_win_lag(spark, d):
    return table(spark, d, "events").select("event_id", F.lag("event_type").over(W.partitionBy("user_id").orderBy("ts", "event_id")).alias("prev"))


@query("SELECT regexp_extract(url, '^([a-z]+)://', 1) AS scheme, count(*) AS n FROM pages GROUP BY ALL")
def o_str_derived(spark, d):
    return table(spark, d, "pages").groupBy(F.regexp_extract("url", "^([a-z]+)://", 1).alias("scheme")).agg(F.count("*").alias("n"))


@query("SELECT CAST(json_extract(props, '$.k') AS BIGINT) AS k, count(*) AS n FROM events GROUP BY ALL")
def o_json(spark, d):
    return table(spark, d, "events").groupBy(F.get_json_object("props", "$.k").cast("long").alias("k")).agg(F.count("*").alias("n"))


@query("SELECT e.event_id, max_by(o.o_orderkey, (o.o_orderdate, o.o_orderkey)) AS o_orderkey FROM events e JOIN orders o ON e.user_id = o.o_custkey AND o.o_orderdate <= e.ts GROUP BY e.event_id")
def o_asof(spark, d):
    """The latest order of each event's customer, by one window over both tables instead of a range join."""
    e = table(spark, d, "events").select(F.col("user_id").alias("k"), "ts", F.lit(1).alias("side"), "event_id", F.lit(None).cast("long").alias("o_orderkey"))
    o = table(spark, d, "orders").select(F.col("o_custkey").alias("k"), F.col("o_orderdate").alias("ts"), F.lit(0).alias("side"), F.lit(None).cast("long").alias("event_id"), "o_orderkey")
    w = W.partitionBy("k").orderBy("ts", "side", "o_orderkey").rowsBetween(W.unboundedPreceding, 0)
    return e.unionByName(o).withColumn("o_orderkey", F.last("o_orderkey", True).over(w)).where("side = 1 and o_orderkey is not null").select("event_id", "o_orderkey")


@query("SELECT date_trunc('day', ts)::DATE AS day, count(*) AS n FROM events GROUP BY ALL")
def s_tumbling(spark, d):
    from .. import streaming

    source = table(spark, d, "events")
    rates = streaming.flag_rates(streaming.events_stream(spark, f"{d}/events.parquet*", source.schema).withColumn("flagged", F.lit(False)), "1 day")
    rows = streaming.run_once(rates.select(F.to_date("w.start").alias("day"), "n"), "s_tumbling", "complete")
    return rows


def _events(spark, d):
    from .. import streaming

    return streaming.events_stream(spark, f"{d}/events.parquet*", table(spark, d, "events").schema)


@query("SELECT w::DATE AS day, count(*) AS n FROM (SELECT unnest([date_trunc('day', ts), date_trunc('day', ts) - INTERVAL 1 DAY]) AS w FROM events) GROUP BY ALL")
def s_sliding(spark, d):
    """Two-day windows that start every day."""
    from .. import streaming

    rates = streaming.flag_rates(_events(spark, d).withColumn("flagged", F.lit(False)), "2 days", "1 day")
    return streaming.run_once(rates.select(F.to_date("w.start").alias("day"), "n"), "s_sliding", "complete")


@query("SELECT user_id, count(*) FILTER (WHERE gap) AS sessions, count(*) AS n FROM (SELECT user_id, coalesce(ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) > INTERVAL 1 DAY, true) AS gap FROM events) GROUP BY ALL")
def s_session(spark, d):
    """Sessions of each user that end after a day without events."""
    from .. import streaming

    found = streaming.sessions(_events(spark, d), "1 day", "user_id").select("user_id", "n")
    return streaming.run_once(found, "s_session", "complete").groupBy("user_id").agg(F.count("*").alias("sessions"), F.sum("n").alias("n"))


@query("SELECT event_type, count(DISTINCT event_id) AS n FROM events GROUP BY ALL")
def s_repeated_loads(spark, d):
    """Every event arrives twice and is kept once."""
    from .. import streaming

    twice = _events(spark, d).union(_events(spark, d))
    return streaming.run_once(streaming.first_loads(twice, "event_id", "4000 days").select("event_id", "event_type"), "s_repeated_loads").groupBy("event_type").agg(F.count("*").alias("n"))


@query("WITH t AS (SELECT event_type, count(*) / sum(count(*)) OVER () AS q FROM events GROUP BY 1), u AS (SELECT user_id, count(*) AS n FROM events GROUP BY 1), c AS (SELECT user_id, event_type, count(*) AS k FROM events GROUP BY ALL) SELECT u.user_id, u.n, round(0.5 * sum(abs(coalesce(k, 0) / u.n - q)), 6) AS distance FROM u CROSS JOIN t LEFT JOIN c ON c.user_id = u.user_id AND c.event_type = t.event_type GROUP BY u.user_id, u.n")
def s_drift(spark, d):
    """Distance of each user's event types from the distribution of the whole history."""
    from .. import streaming

    seen = table(spark, d, "events").groupBy("event_type").count().collect()  # one row per event type
    total = sum(r["count"] for r in seen)
    found = streaming.drift(_events(spark, d), "user_id", "event_type", {r.event_type: r["count"] / total for r in seen}, least=1)
    return streaming.run_once(found, "s_drift", "update").groupBy("user_id").agg(F.max(F.struct("n", "distance")).alias("x")).select("user_id", "x.n", _r("x.distance", "distance"))


_CUT = "(SELECT min(ts)::DATE + CAST(floor(0.8 * (max(ts)::DATE - min(ts)::DATE)) AS INTEGER) FROM events)"


@query(f"SELECT count(*) AS n, 0::BIGINT AS flags FROM events WHERE ts >= {_CUT}")
def w11_load_check(spark, d):
    """A model of the first four fifths of the time checks the rest as a stream; the table has no dependency, so no flag."""
    from .. import streaming

    history = table(spark, d, "events")
    first, last = history.agg(F.min(F.to_date("ts")), F.max(F.to_date("ts"))).first()
    cut = F.date_add(F.lit(first), int(0.8 * (last - first).days))
    attrs = ["event_type", "hour"]
    model = induce(history.where(F.col("ts") < cut).withColumn("hour", F.hour("ts")).select(*attrs), attrs, [], Params(floor=MIN_CONF))
    late = _events(spark, d).where(F.col("ts") >= cut).withColumn("hour", F.hour("ts")).select("event_id", *attrs)
    return streaming.run_once(streaming.audit_stream(late, model).select("flagged"), "w11_load_check").agg(F.count("*").alias("n"), F.sum(F.col("flagged").cast("long")).alias("flags"))


@query(
    f"WITH aw AS {WIDE_SQL}, p AS (SELECT n_name, o_orderstatus, concat('v', (ascii(n_name) + ascii(o_orderstatus) + CASE WHEN {draw_sql('rid', 'w07')} < 0.04::DOUBLE THEN 1 ELSE 0 END) % 4) AS v FROM aw), c AS (SELECT n_name, o_orderstatus, v, count(*) AS cell FROM p GROUP BY ALL), "
    "l AS (SELECT *, sum(cell) OVER w AS n, max(cell) OVER w AS top FROM c WINDOW w AS (PARTITION BY n_name, o_orderstatus)) "
    f"SELECT n_name, o_orderstatus, v, cell, n::BIGINT AS n, round({error_conf_sql('top::DOUBLE / n', 'cell::DOUBLE / n', 'n', BOUNDS, duck=True)}, 6) AS conf FROM l"
)
def w07_two_premises(spark, d):
    """A planted attribute that follows two others but for 4 %: its leaves and the confidence of each value."""
    planted = audit_wide(spark, d).withColumn("v", F.concat(F.lit("v"), F.pmod(F.ascii("n_name") + F.ascii("o_orderstatus") + F.when(draw(F.col("rid"), "w07") < 0.04, 1).otherwise(0), F.lit(4)).cast("string")))
    leaf = alternatives.leaf_table(planted, "v", ["n_name", "o_orderstatus"])
    return leaf.select("n_name", "o_orderstatus", F.col("class").alias("v"), "cell", "n", F.round(F.expr(error_conf_sql("double(top) / n", "double(cell) / n", "n", BOUNDS)), 6).alias("conf"))


_LETTERS = {"umlaut": "[äöüßÄÖÜ]", "grave": "[àèùçâêîôûÀÈÙÇ]", "tilde": "[ñ¿¡Ñ]"}


@query("SELECT " + ", ".join(f"coalesce(regexp_matches(text, '{p}'), false) AS {k}" for k, p in _LETTERS.items()) + ", lang, count(*) AS n FROM documents WHERE lang IS NOT NULL GROUP BY ALL")
def w09_letters_and_language(spark, d):
    df = table(spark, d, "documents").select("lang", *[F.coalesce(F.col("text").rlike(p), F.lit(False)).alias(k) for k, p in _LETTERS.items()])
    return alternatives.leaf_table(df, "lang", list(_LETTERS)).select(*_LETTERS, F.col("class").alias("lang"), F.col("cell").alias("n"))


@query()
def w10_embeddings_control(spark, d):
    """Sixty-four numeric bases with little to tell about the label: leaves grown and records flagged."""
    df = table(spark, d, "embeddings").select(F.col("label").cast("string").alias("label"), *[F.get("embedding", F.lit(i)).cast("double").alias(f"e{i}") for i in range(64)])
    m = induce(df, ["label"], [f"e{i}" for i in range(64)], Params(floor=MIN_CONF, bins=4, max_depth=1), classes=["label"])
    return scoring.flag(scoring.score(df, m)).agg(F.count("*").alias("n"), F.sum(F.col("flagged").cast("long")).alias("flags")).withColumn("leaves", F.lit(sum(1 for _ in m.trees["label"].leaves())))


def _size(root) -> int:
    return 1 + sum(_size(c) for c in root.children.values())


@query()
def w12_pruning(spark, d):
    """Every way to prune and both split criteria, two trees on the polluted relation: model size, rules kept and accuracy."""
    df = polluted(spark, d).select("rid", "clean", "corrupted", *ATTRS).persist()
    out = []
    for prune, criterion in (("none", "gain_ratio"), ("pessimistic", "gain_ratio"), ("min_inst", "gain_ratio"), ("expected_conf", "gain_ratio"), ("expected_conf", "gain")):
        m = induce(df, list(ATTRS), [], Params(floor=MIN_CONF, prune=prune, criterion=criterion, max_depth=2), classes=["o_orderstatus", "r_name"])
        got = evaluate.rates(evaluate.detection_matrix(scoring.flag(scoring.score(df, m)))).first()
        out.append((prune, criterion, sum(_size(t) for t in m.trees.values()), len(rules(m, False)), len(rules(m)), m.passes, got.sensitivity, got.specificity))
    df.unpersist()
    return spark.createDataFrame(out, "prune string, criterion string, nodes int, rules int, rules_kept int, passes int, sensitivity double, specificity double")


@query(
    f"SELECT a.v1, b.v2, count(*) AS n FROM (SELECT {draw_sql('rid', 'ind/v1')} AS u, {draw_sql('rid', 'ind/v2')} AS w FROM {_PLACED}) JOIN {_shares_sql(_PLACED, 'v1')} a ON u >= a.low AND u < a.high JOIN {_shares_sql(_PLACED, 'v2')} b ON w >= b.low AND w < b.high GROUP BY ALL"
)
def b07_independent(spark, d):
    """The margins of the network counted on the orders, sampled for every order without their dependency."""
    placed = _placed(spark, d)
    return placed.select(*[generate.fit_categorical(placed, v).column(F.col("rid"), f"ind/{v}").alias(v) for v in ("v1", "v2")]).groupBy("v1", "v2").agg(F.count("*").alias("n"))


@query()
def b09_residuals(spark, d):
    """Orders by rules still broken, for both ways to choose a change, on the same 40 rules."""
    choices = ("drawn", "least_broken")
    both = [df.groupBy("residual_violations").agg(F.count("*").alias("n")).withColumn("choice", F.lit(c)) for c, df in zip(choices, _adjusted(spark, d, 40, 3, choices, 0.2)[0], strict=True)]
    return both[0].union(both[1])


@query()
def a15_global_check(spark, d):
    """How many of the pairwise natural rules over the orders' attributes the check against the whole set accepts as well."""
    kept: list[Rule] = []
    domains = _order_domains(spark, d)
    some = generate_rules(domains, 5, max_atoms=1, max_depth=0, seed=7)
    for r in some:
        if can_add(kept, r, domains, mode="global"):
            kept.append(r)
    return spark.createDataFrame([("pairwise", len(some)), ("global", len(kept))], "mode string, rules long")


@query()
def a17_rule_texts(spark, d):
    """Rules over the orders' attributes as SQL and JSON, and whether reading the JSON gives the rule back."""
    rows = [(r.id, r.premise.sql(), r.consequence.sql(), to_json(r.premise), from_json(to_json(r.premise)) == r.premise) for r in generate_rules(_order_domains(spark, d), 20, seed=42)]
    return spark.createDataFrame(rows, "rule_id string, premise string, consequence string, premise_json string, same boolean")
