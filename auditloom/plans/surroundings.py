"""Registered queries of what surrounds an audit: joins, grouping sets, windows, set operations, scalars, pruning and minimal sizes."""

from __future__ import annotations

from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.bounds import Bounds, min_inst, normal_quantile
from ..operators import evaluate
from ..operators import score as scoring
from ..operators.tree import Params, induce, rules
from ..sources import NOMINAL, WIDE_SQL, audit_wide, read, table, write
from .catalogue import _LEAF, ORACLES, query
from .wide import BOUNDS, MIN_CONF, one_level, one_level_sql, polluted

LEVELS, CONFS = (0.9, 0.95, 0.975, 0.995), (0.5, 0.8, 0.9, 0.95, 0.99)
EDGES = (10.0, 25.0, 40.0)


# ---- joins and set operations ----


@query("SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders)")
def o_join_semi(spark, d):
    return table(spark, d, "customer").join(table(spark, d, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey")


@query("SELECT coalesce(c_nationkey, s_nationkey) AS nationkey, customers, suppliers FROM (SELECT c_nationkey, count(*) AS customers FROM customer GROUP BY 1) FULL JOIN (SELECT s_nationkey, count(*) AS suppliers FROM supplier GROUP BY 1) ON c_nationkey = s_nationkey")
def o_join_full(spark, d):
    """Both sides are counted before they meet, so the join is of 25 rows whatever the tables hold."""
    c = table(spark, d, "customer").groupBy("c_nationkey").agg(F.count("*").alias("customers"))
    s = table(spark, d, "supplier").groupBy("s_nationkey").agg(F.count("*").alias("suppliers"))
    return c.join(s, F.col("c_nationkey") == F.col("s_nationkey"), "full").select(F.coalesce("c_nationkey", "s_nationkey").alias("nationkey"), "customers", "suppliers")


#: Near this share of wrong values the two measures part: leaves are mixed enough for their sizes to matter.
P_PART = 0.17
_PART = f"WITH {one_level_sql(p=P_PART)}"


def _both(spark, d):
    dirty = polluted(spark, d, P_PART)
    return [one_level(dirty, m).where("flagged").select("rid") for m in ("error_conf", "difference")]


@query(f"{_PART} SELECT rid FROM sc WHERE flagged INTERSECT SELECT rid FROM sc WHERE top - p >= {MIN_CONF}::DOUBLE")
def o_set_intersect(spark, d):
    """Records that both the error confidence and the plain difference flag."""
    conf, plain = _both(spark, d)
    return conf.intersect(plain)


@query(f"{_PART} SELECT rid FROM sc WHERE top - p >= {MIN_CONF}::DOUBLE EXCEPT ALL SELECT rid FROM sc WHERE flagged")
def o_set_except(spark, d):
    """Records that only the difference flags: their leaves are too small, or too mixed, to be sure."""
    conf, plain = _both(spark, d)
    return plain.exceptAll(conf)


# ---- aggregation and windows ----


@query(f"SELECT r_name, c_mktsegment, count(*) AS n FROM {WIDE_SQL} GROUP BY GROUPING SETS ((r_name), (c_mktsegment), ())")
def o_agg_sets(spark, d):
    return audit_wide(spark, d).groupingSets([["r_name"], ["c_mktsegment"], []], "r_name", "c_mktsegment").agg(F.count("*").alias("n"))


@query(f"SELECT c_mktsegment, count(DISTINCT n_name) AS nations, count(*) FILTER (WHERE l_quantity > 40) AS large FROM {WIDE_SQL} GROUP BY 1")
def o_agg_distinct(spark, d):
    return audit_wide(spark, d).groupBy("c_mktsegment").agg(F.countDistinct("n_name").alias("nations"), F.count_if(F.col("l_quantity") > 40).alias("large"))


@query("SELECT l_returnflag, round(corr(l_quantity, l_extendedprice), 6) AS r, round(quantile_cont(l_extendedprice, 0.5), 4) AS median FROM lineitem GROUP BY 1")
def o_agg_statistics(spark, d):
    return table(spark, d, "lineitem").groupBy("l_returnflag").agg(F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("r"), F.round(F.percentile("l_extendedprice", 0.5), 4).alias("median"))


@query(f"{_LEAF} SELECT r_name, place, rid FROM (SELECT r_name, rid, row_number() OVER (PARTITION BY r_name ORDER BY round(conf, 9) DESC, rid) AS place FROM sc WHERE flagged) WHERE place <= 3")
def o_win_rank(spark, d):
    """The three surest suspects of every region; Spark keeps three rows a task and region before the exchange."""
    w = W.partitionBy("r_name").orderBy(F.desc(F.round("conf", 9)), "rid")
    return one_level(polluted(spark, d)).where("flagged").select("r_name", "rid", F.row_number().over(w).cast("long").alias("place")).where("place <= 3")


@query("SELECT l_returnflag, l_quantity, round(sum(n) OVER (PARTITION BY l_returnflag ORDER BY l_quantity) / sum(n) OVER (PARTITION BY l_returnflag), 6) AS share FROM (SELECT l_returnflag, l_quantity, count(*) AS n FROM lineitem GROUP BY ALL)")
def o_win_cume(spark, d):
    """Cumulative shares of quantities; the window runs over counts."""
    cells = table(spark, d, "lineitem").groupBy("l_returnflag", "l_quantity").agg(F.count("*").alias("n"))
    w = W.partitionBy("l_returnflag")
    return cells.select("l_returnflag", "l_quantity", F.round(F.sum("n").over(w.orderBy("l_quantity")) / F.sum("n").over(w), 6).alias("share"))


@query(f"SELECT n_name, c_mktsegment AS majority FROM (SELECT n_name, c_mktsegment, row_number() OVER (PARTITION BY n_name ORDER BY count(*) DESC, c_mktsegment) AS place FROM {WIDE_SQL} GROUP BY n_name, c_mktsegment) WHERE place = 1")
def o_win_majority(spark, d):
    w = W.partitionBy("n_name").orderBy(F.desc("n"), "c_mktsegment")
    cells = audit_wide(spark, d).groupBy("n_name", "c_mktsegment").agg(F.count("*").alias("n"))
    return cells.withColumn("place", F.row_number().over(w)).where("place = 1").select("n_name", F.col("c_mktsegment").alias("majority"))


@query("SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 50")
def o_sort_topk(spark, d):
    return table(spark, d, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(50).select("o_orderkey", "o_totalprice")


# ---- scalars ----


@query(f"SELECT bin, count(*) AS n FROM (SELECT {' + '.join(f'(l_quantity > {e})::BIGINT' for e in EDGES)} AS bin FROM lineitem) GROUP BY 1")
def o_range_bins(spark, d):
    """Bins of declared edges by a look-up in an array, not by a range join."""
    bin_ = F.size(F.filter(F.lit(list(EDGES)), lambda e: e < F.col("l_quantity"))).cast("long")
    return table(spark, d, "lineitem").groupBy(bin_.alias("bin")).agg(F.count("*").alias("n"))


@query("SELECT year(o_orderdate)::BIGINT AS y, month(o_orderdate)::BIGINT AS m, count(*) FILTER (WHERE dayofweek(o_orderdate) IN (0, 6)) AS weekend, min(date_diff('day', DATE '1970-01-01', o_orderdate::DATE)) AS first_day FROM orders GROUP BY ALL")
def o_date(spark, d):
    day = F.to_date("o_orderdate")
    return table(spark, d, "orders").groupBy(F.year(day).cast("long").alias("y"), F.month(day).cast("long").alias("m")).agg(F.count_if(F.dayofweek(day).isin(1, 7)).alias("weekend"), F.min(F.unix_date(day)).cast("long").alias("first_day"))


@query("SELECT conv_id, string_agg(role, ',' ORDER BY turn, role) AS roles, count(*) FILTER (WHERE role = 'assistant') AS answers FROM conversations GROUP BY 1")
def o_array_map(spark, d):
    """A conversation's roles in order of turns, and a count read from a map of roles."""
    turns = table(spark, d, "conversations").groupBy("conv_id").agg(F.array_sort(F.collect_list(F.struct("turn", "role"))).alias("t"))
    roles = F.transform("t", lambda t: t["role"])
    counts = F.map_from_arrays(F.array_distinct(roles), F.transform(F.array_distinct(roles), lambda r: F.size(F.filter(roles, lambda x: x == r))))
    return turns.select("conv_id", F.concat_ws(",", roles).alias("roles"), F.coalesce(F.try_element_at(counts, F.lit("assistant")), F.lit(0)).cast("long").alias("answers"))


@query("SELECT p_partkey, md5(CAST(p_partkey AS VARCHAR)) AS h, round(sqrt(p_retailprice), 6) AS root, round(log2(p_size), 6) AS bits FROM part")
def o_math_hash(spark, d):
    return table(spark, d, "part").select("p_partkey", F.md5(F.col("p_partkey").cast("string")).alias("h"), F.round(F.sqrt("p_retailprice"), 6).alias("root"), F.round(F.log2("p_size"), 6).alias("bits"))


# ---- minimal sizes and pruning ----

_SIZES = ", ".join(f"({level}::DOUBLE, {normal_quantile(level)!r}::DOUBLE, {conf}::DOUBLE)" for level in LEVELS for conf in CONFS)


@query(f"SELECT level, conf, ceil(z * z * (1 + conf) / (1 - conf))::BIGINT AS least FROM (VALUES {_SIZES}) AS t(level, z, conf)")
def c25_min_inst(spark, d):
    """The least pure leaf that can flag a record, for several levels and confidences."""
    return spark.createDataFrame([(x, c, min_inst(c, Bounds("wilson", x))) for x in LEVELS for c in CONFS], "level double, conf double, least long")


def _pruned(spark, d, prune):
    return induce(polluted(spark, d), list(NOMINAL), [], Params(floor=MIN_CONF, prune=prune, max_depth=2), classes=["r_name"])


@query(ORACLES["c28_rules"])
def c17_replacement(spark, d):
    """Rules left by the classic pruning with pessimistic errors: the nations again."""
    found = [(r["class_attr"], r["rule"], r["n"], r["predicted"]) for r in rules(_pruned(spark, d, "pessimistic"), False)]
    return spark.createDataFrame(found, "class_attr string, rule string, n double, predicted string")


@query()
def d06_prune_ablation(spark, d):
    """Rules, sensitivity and specificity of one tree under the four ways of pruning."""
    out = []
    for prune in ("none", "min_inst", "pessimistic", "expected_conf"):
        m = _pruned(spark, d, prune)
        got = evaluate.rates(evaluate.detection_matrix(scoring.flag(scoring.score(polluted(spark, d), m)))).first()
        out.append((prune, len(rules(m, False)), got.sensitivity, got.specificity))
    return spark.createDataFrame(out, "prune string, rules long, sensitivity double, specificity double")


@query(f"{_LEAF}, pl AS (SELECT n_name, any_value(n)::DOUBLE AS n, any_value(top) AS top, any_value(predicted) AS predicted FROM leaf GROUP BY 1) SELECT 'r_name' AS class_attr, n_name, predicted, round({BOUNDS.duck('top', 'n', -1)}, 6) AS lower FROM pl")
def c30_constraints(spark, d):
    """The structure as probabilistic constraints: what a nation's region is, with the lower bound of its share."""
    leaf = one_level(polluted(spark, d)).groupBy("n_name").agg(F.first("n").cast("double").alias("n"), F.first("top").alias("top"), F.first("predicted").alias("predicted"))
    return leaf.select(F.lit("r_name").alias("class_attr"), "n_name", "predicted", F.round(BOUNDS.column("top", "n", -1), 6).alias("lower"))


# ---- parameters of the inducer, readers and writers ----


@query("SELECT 'r_name' AS class_attr, 0::BIGINT AS splits")
def c02_excluded_bases(spark, d):
    """Without the nation among its bases, the region's tree finds nothing to split on."""
    m = induce(polluted(spark, d), list(NOMINAL), [], Params(floor=MIN_CONF), {"r_name": [a for a in NOMINAL if a != "n_name"]}, ["r_name"])
    return spark.createDataFrame([("r_name", sum(1 for path, _ in m.trees["r_name"].leaves() if path))], "class_attr string, splits long")


@query(f"{_LEAF} SELECT useful, count(*) FILTER (WHERE flagged) AS flagged_n FROM sc CROSS JOIN (VALUES ('all'), ('kept')) AS u(useful) GROUP BY useful")
def c29_useful_rules(spark, d):
    """Flags with all rules, and with those alone that are useful: the same."""
    dirty = polluted(spark, d)
    m = induce(dirty, list(NOMINAL), [], Params(floor=MIN_CONF, useful="expected"), classes=["r_name"])
    kept = F.array(F.lit(""), *[F.lit(r["rule"]) for r in rules(m)])
    found = scoring.flag(scoring.score(dirty, m)).where("flagged").withColumn("rule", F.concat(F.lit("n_name = "), "n_name"))
    both = found.select(F.explode(F.array(F.lit("all"), F.when(F.array_contains(kept, F.col("rule")), F.lit("kept")))).alias("useful")).where("useful is not null")
    return both.groupBy("useful").agg(F.count("*").alias("flagged_n"))


@query(" UNION ALL ".join(f"SELECT '{k}' AS kind, count(*) AS n, round(sum(p_retailprice), 2) AS total FROM part" for k in ("parquet", "csv", "json", "orc")))
def o_read_write(spark, d):
    """A table written and read again in four formats, in the session's warehouse."""
    import uuid

    rows, out = table(spark, d, "part").select("p_partkey", "p_brand", "p_retailprice"), None
    home = f"{spark.conf.get('spark.sql.warehouse.dir').rstrip('/')}/_formats-{uuid.uuid4().hex}"
    for kind in ("parquet", "csv", "json", "orc"):
        write(rows, f"{home}/{kind}", kind, ("p_brand",))
        back = read(spark, f"{home}/{kind}", kind, "p_partkey long, p_retailprice double, p_brand string")
        one = back.agg(F.count("*").alias("n"), F.round(F.sum("p_retailprice"), 2).alias("total")).select(F.lit(kind).alias("kind"), "n", "total")
        out = one if out is None else out.union(one)
    return out
