"""Accuracy measures: the detection and correction matrices and what follows from them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def _n(c: Column) -> Column:
    return F.sum(F.when(c, 1).otherwise(0)).cast("long")


def detection_matrix(df: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    """tp, fn, fp, tn of ``flagged`` against ``corrupted``, in one aggregate."""
    c, f = F.col("corrupted"), F.col("flagged")
    return (df.groupBy(*by) if by else df.groupBy()).agg(_n(c & f).alias("tp"), _n(c & ~f).alias("fn"), _n(~c & f).alias("fp"), _n(~c & ~f).alias("tn"))


def rates(m: DataFrame) -> DataFrame:
    """Sensitivity and specificity, and the standard measures beside them; null where undefined."""
    r = lambda a, b: F.round(F.try_divide(F.expr(a).cast("double"), F.expr(b)), 6)
    return m.select(
        "*", r("tp", "tp + fn").alias("sensitivity"), r("tn", "tn + fp").alias("specificity"), r("tp", "tp + fp").alias("precision"), r("tp", "tp + fn").alias("recall"),
        r("2 * tp", "2 * tp + fp + fn").alias("f1"), r("tp + fn", "tp + fn + fp + tn").alias("prevalence"), r("tp + tn", "tp + fn + fp + tn").alias("accuracy"),
    )


def correction_matrix(df: DataFrame, was_right: Column, is_right: Column) -> DataFrame:
    """a: right before and after; b: right, then wrong; c: wrong, then right; d: wrong both times; and the correction gain."""
    m = df.agg(_n(was_right & is_right).alias("a"), _n(was_right & ~is_right).alias("b"), _n(~was_right & is_right).alias("c"), _n(~was_right & ~is_right).alias("d"))
    return m.withColumn("gain", F.round(F.try_divide((F.col("c") - F.col("b")).cast("double"), F.col("c") + F.col("d")), 6))


def precision_at(df: DataFrame, n: int, key: str = "rid") -> DataFrame:
    top = df.orderBy(F.desc("conf"), key).limit(n)
    return top.agg(F.count("*").alias("n"), _n(F.col("corrupted")).alias("hits"))


def roc(df: DataFrame, steps: int = 20) -> DataFrame:
    """Sensitivity and specificity at ``steps`` thresholds; the window runs over the steps' counts."""
    cells = df.groupBy(F.floor(F.least(F.col("conf"), F.lit(1 - 1e-9)) * steps).alias("step")).agg(_n(F.col("corrupted")).alias("bad"), _n(~F.col("corrupted")).alias("good"))
    one = W.partitionBy(F.lit(0))
    down = one.orderBy(F.desc("step")).rowsBetween(W.unboundedPreceding, 0)
    c = cells.select("step", F.sum("bad").over(down).alias("tp"), F.sum("good").over(down).alias("fp"), F.sum("bad").over(one).alias("bad"), F.sum("good").over(one).alias("good"))
    return c.select((F.col("step") / steps).alias("threshold"), F.round(F.try_divide("tp", "bad"), 6).alias("sensitivity"), F.round(1 - F.try_divide("fp", "good"), 6).alias("specificity"))


def quality_profile(scored: DataFrame, attrs: list[str], date: str | None = None) -> DataFrame:
    """Consistency, completeness, an accuracy estimate and actuality of a scored table (with ``flagged``)."""
    nulls = sum((F.when(F.col(a).isNull(), 1).otherwise(0) for a in attrs), F.lit(0))
    aggs = [F.round(1 - F.avg(F.col("flagged").cast("double")), 6).alias("consistency"), F.round(1 - F.sum(nulls) / (F.count("*") * len(attrs)), 6).alias("completeness"), F.count("*").alias("n")]
    return scored.agg(*aggs, *([F.max(date).alias("latest")] if date else []))
