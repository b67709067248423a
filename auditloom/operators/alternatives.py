"""Other dependency models and earlier scores: prior, one-attribute rules, naive Bayes, regression, neighbours, association rules."""

from __future__ import annotations

from functools import reduce
from operator import and_

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .contingency import pair_counts


def leaf_table(df: DataFrame, cls: str, bases: list[str] = ()) -> DataFrame:
    """A one-level model: rows (bases, class, cell, n, top, predicted), one per class value of each base combination."""
    cells = df.where(F.col(cls).isNotNull()).groupBy(*bases, F.col(cls).alias("class")).agg(F.count("*").alias("cell"))
    w = W.partitionBy(*bases) if bases else W.partitionBy(F.lit(0))
    first = F.first("class").over(w.orderBy(F.desc("cell"), "class"))
    return cells.select(*bases, "class", "cell", F.sum("cell").over(w).alias("n"), F.max("cell").over(w).alias("top"), first.alias("predicted"))


def one_attribute_rules(df: DataFrame, classes: list[str], bases: list[str]) -> DataFrame:
    """Rows (class_attr, base_attr, right, n): for each class the base whose value-wise majority is right most often."""
    cells = pair_counts(df, classes, bases)
    best = cells.groupBy("class_attr", "base_attr", "base_value").agg(F.max("n").alias("top"), F.sum("n").alias("n"))
    total = best.groupBy("class_attr", "base_attr").agg(F.sum("top").alias("right"), F.sum("n").alias("n"))
    w = W.partitionBy("class_attr").orderBy(F.desc("right"), "base_attr")
    return total.withColumn("place", F.row_number().over(w)).where("place = 1").drop("place")


def naive_bayes(df: DataFrame, cls: str, bases: list[str], key: str = "rid") -> DataFrame:
    """Rows (key, observed, predicted, share): log probabilities summed from pair counts, with add-one smoothing.

    The model is the pair counts, (attributes x values x classes) cells; each base adds one broadcast join.
    """
    prior = df.where(F.col(cls).isNotNull()).groupBy(F.col(cls).alias("class")).agg(F.count("*").alias("cn"))
    total = df.where(F.col(cls).isNotNull()).agg(F.count("*").alias("t"))
    classes = F.broadcast(prior.join(F.broadcast(total)).select("class", "cn", F.log(F.col("cn") / F.col("t")).alias("lp")))
    rows = df.select(key, F.col(cls).alias("observed"), *bases).join(classes)
    for b in bases:
        cells = df.where(F.col(cls).isNotNull() & F.col(b).isNotNull()).groupBy(F.col(cls).alias("class"), F.col(b)).agg(F.count("*").alias("k"))
        kinds = df.agg(F.countDistinct(b).alias("v"))
        rows = rows.join(F.broadcast(cells), ["class", b], "left").join(F.broadcast(kinds))
        rows = rows.withColumn("lp", F.col("lp") + F.when(F.col(b).isNull(), 0.0).otherwise(F.log((F.coalesce("k", F.lit(0)) + 1) / (F.col("cn") + F.col("v"))))).drop("k", "v")
    best = rows.groupBy(key, "observed").agg(F.max(F.struct(F.round("lp", 9).alias("lp"), F.col("class"))).alias("m"), F.sum(F.exp("lp")).alias("s"))
    return best.select(key, "observed", F.col("m.class").alias("predicted"), F.round(F.exp("m.lp") / F.col("s"), 6).alias("share"))


def linear_regression(df: DataFrame, x: str, y: str) -> DataFrame:
    """One row: slope, intercept and residual deviation of y on x, from sums in one pass."""
    a, b = F.col(x).cast("double"), F.col(y).cast("double")
    s = df.where(a.isNotNull() & b.isNotNull()).agg(F.count("*").alias("n"), F.avg(a).alias("mx"), F.avg(b).alias("my"), F.covar_pop(a, b).alias("cxy"), F.var_pop(a).alias("vx"), F.var_pop(b).alias("vy"))
    slope = F.try_divide("cxy", "vx")
    return s.select("n", F.round(slope, 6).alias("slope"), F.round(F.col("my") - slope * F.col("mx"), 6).alias("intercept"), F.round(F.sqrt(F.greatest(F.lit(0.0), F.col("vy") - slope * F.col("cxy"))), 6).alias("residual"))


def neighbour_votes(df: DataFrame, queries: DataFrame, cls: str, bases: list[str], k: int = 5, key: str = "rid") -> DataFrame:
    """Rows (q, class, v): the classes of the k other records that agree in most ``bases`` with a query, and how many have each.

    Exact: all records with a class are candidates; ties go to the lesser key. A null agrees with nothing. Keys must
    differ; a query without candidates has one row with a null class and no votes.
    Per combination of values only the k + 1 least keys can be among the nearest (one of them may be the query
    itself), and the same holds for the records that agree in a given subset of ``bases``: whoever follows them
    there has k records before it that agree in as many attributes or more. So a combination looks up its group
    of each subset, 2 ** len(bases) groups of k + 1 rows, and its queries share what it finds.
    """
    def values(of: int) -> Column:
        return F.array(*[F.col(b).cast("string") if of >> n & 1 else F.lit(None).cast("string") for n, b in enumerate(bases)])

    def parts(rows: DataFrame, *cols: str) -> DataFrame:
        """One row for each subset of which no value is null."""
        subsets = [F.when(reduce(and_, [F.col(b).isNotNull() for n, b in enumerate(bases) if of >> n & 1], F.lit(True)), F.struct(F.lit(of).alias("subset"), values(of).alias("part"))) for of in range(1 << len(bases))]
        return rows.select(*cols, F.explode(F.filter(F.array(*subsets), lambda s: s.isNotNull())).alias("s")).select(*cols, "s.subset", "s.part")

    def least(rows: DataFrame, by: list[str], order: list, n: int) -> DataFrame:
        return rows.withColumn("place", F.row_number().over(W.partitionBy(*by).orderBy(*order))).where(F.col("place") <= n)

    tuple_ = values((1 << len(bases)) - 1).alias("tuple")
    kept = least(df.where(F.col(cls).isNotNull()).select(F.col(key).alias("rec"), F.col(cls).alias("class"), *bases), bases, ["rec"], k + 1)
    groups = least(parts(kept, "rec", "class"), ["subset", "part"], ["rec"], k + 1).select("subset", "part", "rec", "class")
    asked = queries.select(F.col(key).alias("q"), *bases, tuple_)
    met = parts(asked.dropDuplicates(["tuple"]), "tuple").join(groups, ["subset", "part"])
    near = met.groupBy("tuple", "rec").agg(F.max(F.bit_count("subset")).alias("same"), F.first("class").alias("class"))
    near = least(near, ["tuple"], [F.desc("same"), "rec"], k + 1).groupBy("tuple").agg(F.array_sort(F.collect_list(F.struct("place", "rec", "class"))).alias("near"))
    others = F.slice(F.filter("near", lambda x: x["rec"] != F.col("q")), 1, k)
    return asked.join(near, "tuple", "left").select("q", F.explode_outer(F.transform(others, lambda x: x["class"])).alias("class")).groupBy("q", "class").agg(F.count("class").alias("v"))


def neighbours(df: DataFrame, queries: DataFrame, cls: str, bases: list[str], k: int = 5, key: str = "rid") -> DataFrame:
    """Rows (key, predicted), one per query: majority class of its ``neighbour_votes``, equal votes to the greater class."""
    votes = neighbour_votes(df, queries, cls, bases, k, key)
    return votes.groupBy(F.col("q").alias(key)).agg(F.max_by("class", F.struct("v", "class")).alias("predicted"))


def association_rules(df: DataFrame, attrs: list[str], min_support: int, min_conf: float) -> DataFrame:
    """Rows (base_attr, base_value, class_attr, class_value, n, conf) of one-premise rules."""
    cells = pair_counts(df, attrs, attrs)
    w = W.partitionBy("class_attr", "base_attr", "base_value")
    r = cells.withColumn("size", F.sum("n").over(w)).withColumn("conf", F.col("n") / F.col("size"))
    return r.where((F.col("n") >= min_support) & (F.col("conf") >= min_conf)).select("base_attr", "base_value", "class_attr", "class_value", "n", "conf")


def rule_sum_score(df: DataFrame, mined: DataFrame, attrs: list[str], key: str = "rid") -> DataFrame:
    """Rows (key, score, violated): summed confidence of all mined rules that a record violates (the earlier combination)."""
    pairs = F.array(*[F.struct(F.lit(a).alias("attr"), F.col(a).cast("string").alias("value")) for a in attrs])
    row = df.select(key, F.explode(pairs).alias("p"), F.map_from_entries(pairs).alias("all")).where("p.value is not null")
    r = F.broadcast(mined.select(F.col("base_attr").alias("ba"), F.col("base_value").alias("bv"), "class_attr", "class_value", "conf"))
    hit = row.join(r, (F.col("p.attr") == F.col("ba")) & (F.col("p.value") == F.col("bv"))).where(F.col("all")[F.col("class_attr")] != F.col("class_value"))
    return hit.groupBy(key).agg(F.round(F.sum("conf"), 6).alias("score"), F.count("*").alias("violated"))
