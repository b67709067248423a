"""Counts of (base value, class value) pairs, and the split measures that are computed from them alone."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def pair_counts(df: DataFrame, classes: list[str], bases: list[str]) -> DataFrame:
    """Rows (class_attr, base_attr, base_value, class_value, n) for all pairs, from one grouping-sets aggregate.

    Rows with a null on either side count for no pair of theirs.
    """
    names = sorted({*classes, *bases})
    pairs = [(c, b) for c in classes for b in bases if b != c]
    once = sorted({tuple(sorted(p)) for p in pairs})
    wide = df.select(*[F.col(n).cast("string").alias(n) for n in names])
    sets = wide.groupingSets([[F.col(a), F.col(b)] for a, b in once], *[F.col(n) for n in names])
    cells = sets.agg(F.count("*").alias("n"), F.grouping_id(*names).alias("set"))
    bit = {n: 1 << (len(names) - 1 - i) for i, n in enumerate(names)}
    full = (1 << len(names)) - 1
    found = [F.when(F.col("set") == full - bit[c] - bit[b], F.struct(F.lit(c).alias("class_attr"), F.lit(b).alias("base_attr"), F.col(b).alias("base_value"), F.col(c).alias("class_value"), "n")) for c, b in pairs]
    return cells.select(F.explode(F.filter(F.array(*found), lambda x: x.isNotNull())).alias("x")).select("x.*").where("base_value is not null and class_value is not null")


def _entropy(n: str, total: str) -> str:
    return f"-sum(CASE WHEN {n} > 0 THEN ({n} / {total}) * log2({n} / {total}) ELSE 0 END)"


def split_measures(cells: DataFrame) -> DataFrame:
    """Rows (class_attr, base_attr, entropy, gain, split_info, gain_ratio, best_child) from pair counts.

    gain_ratio is null where only one branch is populated; best_child is the largest class count in a child.
    """
    pair, branch = W.partitionBy("class_attr", "base_attr"), W.partitionBy("class_attr", "base_attr", "base_value")
    c = cells.withColumn("total", F.sum("n").over(pair).cast("double")).withColumn("size", F.sum("n").over(branch).cast("double"))
    inside = c.groupBy("class_attr", "base_attr", "base_value", "size", "total").agg(F.expr(_entropy("n", "size")).alias("h"), F.max("n").alias("best"))
    split = inside.groupBy("class_attr", "base_attr").agg(F.expr("sum(size / total * h)").alias("rest"), F.expr(_entropy("size", "total")).alias("split_info"), F.max("best").alias("best_child"))
    own = c.groupBy("class_attr", "base_attr", "class_value", "total").agg(F.sum("n").alias("n")).groupBy("class_attr", "base_attr").agg(F.expr(_entropy("n", "total")).alias("entropy"))
    both = own.join(split, ["class_attr", "base_attr"]).withColumn("gain", F.greatest(F.lit(0.0), F.col("entropy") - F.col("rest")))
    return both.select("class_attr", "base_attr", "entropy", "gain", "split_info", F.when(F.col("split_info") > 1e-12, F.col("gain") / F.col("split_info")).alias("gain_ratio"), "best_child")


def root_splits(measures: DataFrame, least: int, criterion: str = "gain_ratio") -> DataFrame:
    """The best base attribute for each class: highest measure, then name; only splits with a child of ``least`` of one class."""
    able = measures.where((F.col("best_child") >= least) & F.col("gain_ratio").isNotNull() & (F.col("gain") > 1e-9))
    rank = F.row_number().over(W.partitionBy("class_attr").orderBy(F.desc(F.round(criterion, 9)), "base_attr"))
    return able.withColumn("place", rank).where("place = 1").drop("place")


def thresholds(df: DataFrame, base: str, cls: str) -> DataFrame:
    """Rows (threshold, gain) for every occurring value of an ordered base: records up to it against those above.

    Class counts per distinct value are summed along the values; the windows run over those counts, not over records.
    """
    cells = df.where(F.col(base).isNotNull() & F.col(cls).isNotNull()).groupBy(F.col(base).cast("double").alias("v"), F.col(cls).cast("string").alias("c")).agg(F.count("*").alias("n"))
    grid = cells.select("v").distinct().crossJoin(F.broadcast(cells.select("c").distinct())).join(cells, ["v", "c"], "left").fillna(0, ["n"])  # values x classes, both domains
    up = W.partitionBy("c").orderBy("v").rowsBetween(W.unboundedPreceding, 0)
    grid = grid.withColumn("low", F.sum("n").over(up)).withColumn("all", F.sum("n").over(W.partitionBy("c"))).withColumn("high", F.col("all") - F.col("low"))
    size = grid.groupBy("v").agg(F.sum("low").cast("double").alias("l"), F.sum("high").cast("double").alias("h"), F.sum("all").cast("double").alias("t"))
    terms = grid.join(size, "v").where("h > 0").groupBy("v", "l", "h", "t").agg(F.expr(_entropy("low", "l")).alias("hl"), F.expr(_entropy("high", "h")).alias("hh"), F.expr(_entropy("all", "t")).alias("hc"))
    return terms.select(F.col("v").alias("threshold"), F.expr("greatest(0D, hc - (l / t * hl + h / t * hh))").alias("gain"))


def equal_frequency_bins(df: DataFrame, column: str, bins: int) -> DataFrame:
    """Rows (bin, lo, hi, n): about equally many records each, equal values together. The window runs over distinct values."""
    counts = df.where(F.col(column).isNotNull()).groupBy(F.col(column).cast("double").alias("v")).agg(F.count("*").alias("n"))
    ranked = counts.withColumn("up", F.sum("n").over(W.partitionBy(F.lit(0)).orderBy("v"))).withColumn("all", F.sum("n").over(W.partitionBy(F.lit(0))))
    placed = ranked.withColumn("bin", F.least(F.lit(bins - 1), F.floor((F.col("up") - F.col("n")) * bins / F.col("all"))).cast("int"))
    return placed.groupBy("bin").agg(F.min("v").alias("lo"), F.max("v").alias("hi"), F.sum("n").alias("n"))


def bin_edges(df: DataFrame, column: str, bins: int, method: str = "approx", error: float = 1e-4) -> list[float]:
    """Upper edges of equal-frequency bins, all but the last; 'approx' takes one quantile sketch."""
    if method == "exact":
        return [r.hi for r in equal_frequency_bins(df, column, bins).orderBy("bin").collect()][:-1]  # one row per bin
    return sorted(set(df.select(F.col(column).cast("double").alias(column)).approxQuantile(column, [i / bins for i in range(1, bins)], error)))
