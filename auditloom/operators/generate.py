"""Artificial tables: start distributions, Bayesian networks and adjustment to a rule set."""

from __future__ import annotations

import hashlib
import math
from collections.abc import Callable, Iterator
from dataclasses import dataclass, replace

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import LongType, StructField, StructType

from ..functions.draws import draw
from ..logic.formula import Rule, negate, predicates, to_dnf
from ..logic.satisfy import Domain, narrow


@dataclass(frozen=True)
class Uniform:
    values: tuple = ()
    low: float = 0.0
    high: float = 1.0

    def column(self, key: Column, stream: str) -> Column:
        u = draw(key, stream)
        if self.values:
            return F.element_at(F.array(*map(F.lit, self.values)), (F.floor(u * len(self.values)) + 1).cast("int"))
        return F.floor(self.low + u * (self.high - self.low + 1))


@dataclass(frozen=True)
class Normal:
    mu: float
    sigma: float
    low: float
    high: float

    def column(self, key: Column, stream: str) -> Column:
        r = F.sqrt(-2 * F.log(1 - draw(key, f"{stream}/r")))
        z = r * F.cos(2 * math.pi * draw(key, f"{stream}/a"))
        return F.greatest(F.lit(self.low), F.least(F.lit(self.high), F.round(self.mu + self.sigma * z)))


@dataclass(frozen=True)
class Exponential:
    rate: float
    low: float
    high: float

    def column(self, key: Column, stream: str) -> Column:
        return F.least(F.lit(self.high), F.lit(self.low) + F.floor(-F.log(1 - draw(key, stream)) / self.rate))


@dataclass(frozen=True)
class Categorical:
    values: tuple
    weights: tuple

    def column(self, key: Column, stream: str) -> Column:
        return inverse_cdf(self.values, self.weights, draw(key, stream))


def inverse_cdf(values: tuple, weights: tuple, u: Column) -> Column:
    total, up, out = sum(weights), 0.0, None
    for v, w in list(zip(values, weights, strict=True))[:-1]:
        up += w / total
        out = F.when(u < round(up, 12), F.lit(v)) if out is None else out.when(u < round(up, 12), F.lit(v))
    return F.lit(values[-1]) if out is None else out.otherwise(F.lit(values[-1]))


@dataclass(frozen=True)
class BayesNet:
    """``parents``: node -> names of its parents, in an order where parents come first. ``cpts``: node -> {parent values: {value: weight}}."""

    parents: dict
    cpts: dict

    def sample(self, df: DataFrame, key: str = "rid", stream: str = "net") -> DataFrame:
        for node, above in self.parents.items():
            u, out = draw(F.col(key), f"{stream}/{node}"), None
            for given, shares in sorted(self.cpts[node].items()):
                value = inverse_cdf(tuple(shares), tuple(shares.values()), u)
                fits = F.lit(True)
                for name, v in zip(above, given, strict=True):
                    fits = fits & (F.col(name) == v)
                out = F.when(fits, value) if out is None else out.when(fits, value)
            df = df.withColumn(node, out)
        return df


def fit_cpts(df: DataFrame, node: str, parents: tuple[str, ...], laplace: float = 0.0) -> DataFrame:
    """Rows (parents, value, n, p, cum_p) of one node's conditional table: one aggregate and windows over its cells."""
    cells = df.where(F.col(node).isNotNull()).groupBy(*parents, F.col(node).alias("value")).agg(F.count("*").alias("n"))
    w = W.partitionBy(*parents)
    p = (F.col("n") + laplace) / F.sum(F.col("n") + laplace).over(w)
    return cells.withColumn("p", p).withColumn("cum_p", F.sum("p").over(w.orderBy("value").rowsBetween(W.unboundedPreceding, 0)))


def fit_net(df: DataFrame, parents: dict[str, tuple[str, ...]], laplace: float = 0.0) -> BayesNet:
    """A network with tables counted on ``df``; each table has one row per value and parent combination."""
    cpts: dict = {}
    for node, above in parents.items():
        cpts[node] = {}
        for r in fit_cpts(df, node, above, laplace).orderBy(*above, "value").collect():
            cpts[node].setdefault(tuple(r[a] for a in above), {})[r.value] = r.p
    return BayesNet(parents, cpts)


def _fitted(df: DataFrame, *measures: Column) -> tuple:
    """Measures of an attribute by one aggregate, to six digits: the order in which rows are added can't show."""
    return tuple(v if v is None else round(float(v), 6) for v in df.agg(*measures).first())


def fit_uniform(df: DataFrame, name: str) -> Uniform | Categorical:
    """Each of the values that an attribute has, equally often; null where it has none."""
    values = tuple(sorted(r[0] for r in df.select(name).distinct().collect() if r[0] is not None))
    return Uniform(values) if values else Categorical((None,), (1,))


def fit_normal(df: DataFrame, name: str) -> Normal | Categorical:
    """The attribute's mean and deviation, within its least and greatest value; null where it has none."""
    mu, sigma, low, high = _fitted(df, F.avg(name), F.stddev_pop(name), F.min(name), F.max(name))
    return Categorical((None,), (1,)) if mu is None else Normal(mu, sigma, low, high)


def fit_exponential(df: DataFrame, name: str) -> Exponential | Categorical:
    """From the whole number below the attribute's least value to the one above its greatest, with its mean; null where it has none."""
    mean, low, high = _fitted(df, F.avg(name), F.floor(F.min(name)), F.ceil(F.max(name)))
    if mean is None:
        return Categorical((None,), (1,))
    return Exponential(1 / (mean - low) if mean > low else math.inf, low, high)


def fit_categorical(df: DataFrame, name: str) -> Categorical:
    """The values that an attribute has, each as often as it has it; null where it has none."""
    cells = sorted((r[0], r[1]) for r in df.where(F.col(name).isNotNull()).groupBy(name).count().collect())
    return Categorical(*zip(*cells, strict=True)) if cells else Categorical((None,), (1,))


def start_values(spark: SparkSession, n: int, dists: dict[str, object], nets: list[BayesNet] = (), seed: int = 42, partitions: int | None = None) -> DataFrame:
    """n records (rid, attributes) before any adjustment."""
    df = spark.range(0, n, 1, partitions) if partitions else spark.range(n)
    df = df.select(F.col("id").alias("rid"))
    for i, net in enumerate(nets):
        df = net.sample(df, stream=f"{seed}/net{i}")
    return df.select("*", *[d.column(F.col("rid"), f"{seed}/{name}").alias(name) for name, d in dists.items()])


def _unit(key: object, stream: str) -> float:
    """The portable draw as a float."""
    return (int.from_bytes(hashlib.md5(f"{key}|{stream}".encode()).digest()[:7], "big") >> 4) / float(1 << 52)


def _fitting(r, current: object, draw_u: Callable[[], float]):
    """The current value if the range that propagation left allows it, else one drawn from that range."""
    if not r.may_value:
        return None
    if current is None and r.may_null:
        return None
    if r.values is not None:
        return current if current in r.values else sorted(r.values)[int(draw_u() * len(r.values))]
    if current is not None and r.low <= current <= r.high and current not in r.barred:
        return current
    return float(r.low + int(draw_u() * (r.high - r.low + 1)))


def _ways(f, domains: dict[str, Domain]) -> list[tuple[list[str], dict]]:
    """(attributes, ranges) of each conjunction of a formula's normal form that one record's values can reach."""
    terms = [(t, narrow(t, domains)) for t in to_dnf(f) if not any(a.relational for a in t)]
    return [(sorted(set().union(*(a.attributes() for a in t))), r) for t, r in terms if r is not None]


def repair(df: DataFrame, rules: list[Rule], domains: dict[str, Domain], max_passes: int = 3, seed: int = 42, key: str = "rid", choice: str = "drawn") -> DataFrame:
    """Adjusts records until they keep the rules; ``residual_violations`` counts the rules still broken after ``max_passes``.

    A way to mend a rule is a conjunction of a normal form; values that it already allows stay, others are
    drawn inside the ranges it leaves. ``choice`` 'drawn' takes a random way to hold the consequence.
    'least_broken' tries every way to hold the consequence, then every way to leave the premise by a value,
    and takes the one that leaves the fewest rules broken: sets that are natural pair by pair may still
    clash in a record, where no value of the consequence helps. Row-local, in Arrow batches and without an
    exchange: chained projections of many rules would multiply into one another when Catalyst merges them.
    """
    known = {a: replace(d, nullable=False) for a, d in domains.items()}
    plans = [(rule, _ways(rule.consequence, domains), _ways(negate(rule.premise), known) if choice == "least_broken" else []) for rule in rules]
    touching: dict[str, list[int]] = {}
    for i, rule in enumerate(rules):
        for a in rule.premise.attributes() | rule.consequence.attributes():
            touching.setdefault(a, []).append(i)
    schema = StructType([*(StructField(f.name, f.dataType) for f in df.schema.fields), StructField("residual_violations", LongType())])

    def mended(row: dict, way: tuple, stream: str) -> dict:
        return {a: _fitting(way[1][a], row[a], lambda a=a: _unit(row[key], f"{stream}/{a}")) for a in way[0]}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        every, each = predicates(rules), [predicates([rule]) for rule in rules]
        near: dict[tuple, Callable] = {}

        def held(names: tuple, row: dict) -> int:
            """How many of the rules that touch the attributes hold."""
            if names not in near:
                near[names] = predicates([rules[i] for i in sorted({i for a in names for i in touching.get(a, ())})])
            return sum(near[names](row))

        def change(row: dict, ways: list, outs: list, stream: str) -> dict:
            if choice == "drawn":
                return mended(row, ways[int(_unit(row[key], stream) * len(ways))], stream) if ways else {}
            tries = [mended(row, w, f"{stream}/{n}") for n, w in enumerate(ways + outs)]
            ranked = [(held(tuple(v), row) - held(tuple(v), {**row, **v}), n >= len(ways)) for n, v in enumerate(tries)]
            best = [n for n, r in enumerate(ranked) if r == min(ranked)]
            return tries[best[0] if len(best) == 1 else min(best, key=lambda n: (_unit(row[key], f"{stream}/{n}/tie"), n))] if tries else {}

        for batch in batches:
            rows = batch.to_pylist()
            for row in rows:
                now = every(row)
                for p in range(max_passes):
                    if all(now):
                        break
                    for i, ok in enumerate(now):
                        if not ok and not each[i](row)[0]:
                            rule, ways, outs = plans[i]
                            row.update(change(row, ways, outs, f"{seed}/repair{p}/{rule.id}"))
                    now = every(row)
                row["residual_violations"] = len(now) - sum(now)
            yield pa.RecordBatch.from_pylist(rows, schema=to_arrow_schema(schema))

    return df.mapInArrow(run, schema)
