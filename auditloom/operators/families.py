"""Dependency models of any kind in the audit: whatever tells class shares and the size behind them can be scored.

A ``Dependency`` says where a record looks (``at``), what it holds (``observed``) and which class shares, drawn from
how many instances, stand at each such place (``table``). ``audit_with`` turns any number of them into the
findings, ``conf``, ``worst_attr`` and ``proposal`` that trees give, so ranking, flags and measures apply to all.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.bounds import Bounds, error_conf_sql
from ..sources import number
from .alternatives import neighbour_votes, one_attribute_rules
from .contingency import bin_edges


@dataclass(frozen=True)
class Dependency:
    """``table``: rows (at, shares map<string,double>, n). ``small``: it holds one row, or a documented few."""

    family: str
    attr: str
    at: Column
    observed: Column
    table: DataFrame
    small: bool = False


def _text(a: str) -> Column:
    return F.col(a).cast("string")


def _place(bases: list[str]) -> Column:
    return F.array(*[_text(b) for b in bases]) if bases else F.array().cast("array<string>")


def _shares(df: DataFrame, at: Column, observed: Column) -> DataFrame:
    """Class shares and sizes by place; a map has one entry for each class value."""
    cells = df.where(observed.isNotNull()).groupBy(at.alias("at"), observed.alias("class")).agg(F.count("*").cast("double").alias("cell"))
    whole = cells.groupBy("at").agg(F.collect_list(F.struct("class", "cell")).alias("cells"), F.sum("cell").alias("n"))
    return whole.select("at", F.map_from_entries(F.transform("cells", lambda x: F.struct(x["class"], x["cell"] / F.col("n")))).alias("shares"), "n")


def prior(df: DataFrame, cls: str) -> Dependency:
    """The class distribution of the whole table, whatever the record says elsewhere."""
    return Dependency("prior", cls, _place([]), _text(cls), _shares(df, _place([]), _text(cls)), True)


def one_rule(df: DataFrame, cls: str, bases: list[str]) -> Dependency:
    """Shares by the values of the one base whose majorities are right most often."""
    best = one_attribute_rules(df, [cls], bases).first()
    if best is None:
        return prior(df, cls)
    at = _place([best.base_attr])
    return Dependency("one_rule", cls, at, _text(cls), _shares(df, at, _text(cls)))


def naive_bayes(df: DataFrame, cls: str, bases: list[str]) -> Dependency:
    """Posterior shares of each combination of base values that occurs, from add-one smoothed pair counts.

    n is the number of instances with a class, as all of them take part. A null base says nothing. Class
    values and the number of values of each base come to the driver; pair counts are joined by value.
    """
    seen = df.where(F.col(cls).isNotNull())
    counts = {r["class"]: r["n"] for r in seen.groupBy(_text(cls).alias("class")).agg(F.count("*").alias("n")).orderBy("class").collect()}
    total = sum(counts.values())
    kinds = df.agg(*[F.countDistinct(b).alias(b) for b in bases]).first()
    rows = df.select(*[_text(b).alias(b) for b in bases]).distinct()
    logs = [F.lit(math.log(n / total)) for n in counts.values()]
    for i, b in enumerate(bases):
        cells = seen.where(F.col(b).isNotNull()).groupBy(_text(b).alias(f"__v{i}"), _text(cls).alias("class")).agg(F.count("*").alias("k"))
        cells = cells.groupBy(f"__v{i}").agg(F.map_from_entries(F.collect_list(F.struct("class", "k"))).alias(f"__k{i}"))
        rows = rows.join(cells, F.col(b) == F.col(f"__v{i}"), "left")
        told = [F.log((F.coalesce(F.try_element_at(f"__k{i}", F.lit(c)), F.lit(0)) + 1) / (n + kinds[b])) for c, n in counts.items()]
        logs = [x + F.when(F.col(b).isNull(), 0.0).otherwise(t) for x, t in zip(logs, told, strict=True)]
    rows = rows.select(_place(bases).alias("at"), F.array(*logs).alias("logs")) if counts else rows.limit(0).select(_place(bases).alias("at"), F.array().cast("array<double>").alias("logs"))
    weights = rows.withColumn("w", F.transform("logs", lambda x: F.exp(x - F.array_max("logs"))))
    share = F.transform("w", lambda x: x / F.aggregate("w", F.lit(0.0), lambda s, y: s + y))
    table = weights.select("at", F.map_from_arrays(F.lit(list(counts)) if counts else F.array().cast("array<string>"), share).alias("shares"), F.lit(float(total)).alias("n"))
    return Dependency("naive_bayes", cls, _place(bases), _text(cls), table)


def nearest(df: DataFrame, cls: str, bases: list[str], k: int = 50, key: str = "rid") -> Dependency:
    """Shares among the k other records that agree in most bases; n is the number that voted."""
    votes = neighbour_votes(df, df, cls, bases, k, key).where("class is not null")
    whole = votes.groupBy("q").agg(F.collect_list(F.struct(F.col("class").cast("string").alias("class"), "v")).alias("cells"), F.sum("v").cast("double").alias("n"))
    table = whole.select(F.col("q").alias("at"), F.map_from_entries(F.transform("cells", lambda x: F.struct(x["class"], x["v"] / F.col("n")))).alias("shares"), "n")
    return Dependency("nearest", cls, F.col(key), _text(cls), table)


def fit_linear(df: DataFrame, y: str, xs: list[str]) -> list[float]:
    """Least squares of y on several predictors: intercept and slopes, from sums of products in one pass.

    Rows with a null take no part. Values are taken from their means first, so large offsets cost no digits.
    """
    cols = {a: number(a, df.schema[a].dataType) for a in (*xs, y)}
    rows = df.select(*[c.cast("double").alias(a) for a, c in cols.items()]).dropna()
    means = rows.agg(*[F.avg(a).alias(a) for a in cols]).first()
    if means[y] is None:
        return [0.0] * (len(xs) + 1)
    away = {a: F.col(a) - means[a] for a in cols}
    pairs = [(a, b) for i, a in enumerate(xs) for b in (*xs[i:], y)]
    sums = rows.agg(*[F.avg(away[a] * away[b]).alias(f"p{i}") for i, (a, b) in enumerate(pairs)]).first()
    found = {p: v for p, v in zip(pairs, sums, strict=True)}
    square = np.array([[found.get((a, b), found.get((b, a))) for b in xs] for a in xs])
    slopes = np.linalg.lstsq(square, np.array([found[a, y] for a in xs]), rcond=None)[0]
    return [float(means[y] - sum(s * means[x] for s, x in zip(slopes, xs, strict=True))), *map(float, slopes)]


def regression(df: DataFrame, cls: str, bases: list[str], bins: int = 8) -> Dependency:
    """An ordered class by least squares on ordered bases: shares of its bins among records whose fit has the same bin."""
    cut = bin_edges(df.select(number(cls, df.schema[cls].dataType).alias(cls)), cls, bins)
    base, *slopes = fit_linear(df, cls, bases)
    fitted = sum((F.lit(s) * number(x, df.schema[x].dataType) for s, x in zip(slopes, bases, strict=True)), F.lit(base))

    def bin_of(value: Column) -> Column:
        return F.when(value.isNotNull(), sum((F.when(value > e, 1).otherwise(0) for e in cut), F.lit(0))).cast("string")

    at, observed = bin_of(F.round(fitted, 9)), bin_of(number(cls, df.schema[cls].dataType))
    return Dependency("regression", cls, at, observed, _shares(df.where(at.isNotNull()), at, observed), True)


def audit_with(df: DataFrame, found: list[Dependency], bounds: Bounds = Bounds()) -> DataFrame:
    """Adds ``findings``, ``conf``, ``worst_attr`` and ``proposal`` from models of any kind, in place of columns so named.

    A record that stands nowhere in a table, or whose value is missing, gets no finding there. Equal shares are
    predicted in the order of their names. Each model costs one join by place; tables of one row or of a few bins
    are broadcast.
    """
    rows = df.drop("findings", "conf", "worst_attr", "proposal")
    names = rows.columns
    for i, d in enumerate(found):
        ranked = F.array_sort(F.transform(F.map_entries("shares"), lambda e: F.struct((-F.round(e["value"], 12)).alias("less"), e["key"].alias("class"), e["value"].alias("p"))))
        told = d.table.select(F.col("at").alias(f"__at{i}"), F.struct("shares", "n", F.get(ranked, F.lit(0)).alias("top")).alias(f"__t{i}"))
        rows = rows.withColumn(f"__here{i}", d.at).withColumn(f"__seen{i}", d.observed)
        rows = rows.join(F.broadcast(told) if d.small else told, F.col(f"__here{i}") == F.col(f"__at{i}"), "left")
        p_obs = F.coalesce(F.try_element_at(f"__t{i}.shares", F.col(f"__seen{i}")), F.lit(0.0))
        parts = F.struct(F.lit(d.attr).alias("attr"), F.col(f"__seen{i}").alias("observed"), F.col(f"__t{i}.top.class").alias("predicted"), F.col(f"__t{i}.top.p").alias("p_top"), p_obs.alias("p_obs"), F.col(f"__t{i}.n").alias("n"))
        rows = rows.withColumn(f"__f{i}", F.when(F.col(f"__t{i}").isNotNull() & F.col(f"__seen{i}").isNotNull(), parts)).drop(f"__here{i}", f"__seen{i}", f"__at{i}", f"__t{i}")
    every = F.filter(F.array(*[F.col(f"__f{i}") for i in range(len(found))]), lambda f: f.isNotNull())
    conf = F.expr(f"transform(__every, f -> named_struct('attr', f.attr, 'observed', f.observed, 'predicted', f.predicted, 'p_top', f.p_top, 'p_obs', f.p_obs, 'n', f.n, 'conf', {error_conf_sql('f.p_top', 'f.p_obs', 'f.n', bounds)}))")
    rows = rows.withColumn("__every", every).select(*names, conf.alias("findings"))
    worst = F.array_max(F.transform("findings", lambda f, i: F.struct(F.round(f["conf"], 12).alias("conf"), (-i).alias("first"), f["attr"].alias("attr"), f["predicted"].alias("predicted"))))
    rows = rows.withColumn("__worst", worst).withColumn("conf", F.coalesce("__worst.conf", F.lit(0.0)))
    return rows.withColumn("worst_attr", F.when(F.col("conf") > 0, F.col("__worst.attr"))).withColumn("proposal", F.when(F.col("conf") > 0, F.col("__worst.predicted"))).drop("__worst")
