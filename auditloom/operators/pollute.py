"""Controlled corruption: five polluters, each logged, and the truth from comparing clean and dirty values."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.draws import draw


@dataclass(frozen=True)
class WrongValue:
    attr: str
    values: tuple
    p: float
    name: str = "wrong_value"

    def change(self, key: Column, fires: Column, cols: dict[str, Column]) -> dict[str, Column]:
        new = F.element_at(F.array(*map(F.lit, self.values)), (F.floor(draw(key, f"{self.attr}/new") * len(self.values)) + 1).cast("int"))
        return {self.attr: F.when(fires, new).otherwise(cols[self.attr])}


@dataclass(frozen=True)
class Nullify:
    attr: str
    p: float
    name: str = "nullify"

    def change(self, key: Column, fires: Column, cols: dict[str, Column]) -> dict[str, Column]:
        return {self.attr: F.when(~fires, cols[self.attr])}


@dataclass(frozen=True)
class Clamp:
    attr: str
    low: float | None
    high: float | None
    p: float
    name: str = "clamp"

    def change(self, key: Column, fires: Column, cols: dict[str, Column]) -> dict[str, Column]:
        value = cols[self.attr]
        cut = value if self.low is None else F.greatest(value, F.lit(self.low))
        cut = cut if self.high is None else F.least(cut, F.lit(self.high))
        return {self.attr: F.when(fires & value.isNotNull(), cut).otherwise(value)}


@dataclass(frozen=True)
class Swap:
    attr: str
    other: str
    p: float
    name: str = "swap"

    def change(self, key: Column, fires: Column, cols: dict[str, Column]) -> dict[str, Column]:
        a, b = cols[self.attr], cols[self.other]
        return {self.attr: F.when(fires, b).otherwise(a), self.other: F.when(fires, a).otherwise(b)}


@dataclass(frozen=True)
class Duplicate:
    """Copies a record with probability ``p``, drops it with ``p_delete``."""

    p: float
    p_delete: float = 0.0
    name: str = "duplicate"


def pollute(df: DataFrame, polluters: list, factor: float = 1.0, key: str = "rid", seed: str = "s") -> DataFrame:
    """Dirty rows with ``clean`` (the values before), ``log`` (every polluter that fired, old and new) and ``copy_no``.

    Each polluter fires for a record with its probability times ``factor`` (at most 1). Row-local projections;
    copies come from one explode.
    """
    attrs = [c for c in df.columns if c != key]
    df = df.withColumn("clean", F.struct(*attrs)).withColumn("log", F.array().cast("array<struct<polluter:string,attr:string,old:string,new:string>>"))
    copies = F.lit(1)
    for n, p in enumerate(polluters):
        u = draw(F.col(key), f"{seed}/{n}/{p.name}")
        if isinstance(p, Duplicate):
            gone = draw(F.col(key), f"{seed}/{n}/delete") < min(1.0, p.p_delete * factor)
            copies = F.when(gone, 0).otherwise(copies + F.when(u < min(1.0, p.p * factor), 1).otherwise(0))
            continue
        fires = u < min(1.0, p.p * factor)
        new = p.change(F.col(key), fires, {a: F.col(a) for a in attrs})
        told = F.array(*[F.struct(F.lit(p.name).alias("polluter"), F.lit(a).alias("attr"), F.col(a).cast("string").alias("old"), v.cast("string").alias("new")) for a, v in new.items()])
        df = df.select(*[new[c].alias(c) if c in new else F.when(fires, F.concat("log", told)).otherwise(F.col("log")).alias("log") if c == "log" else F.col(c) for c in df.columns])
    copies = F.greatest(copies, F.lit(0)).cast("int")
    return df.withColumn("copy_no", F.explode(F.when(copies > 0, F.sequence(F.lit(0), copies - 1)).otherwise(F.array().cast("array<int>"))))


def log(dirty: DataFrame, key: str = "rid") -> DataFrame:
    """Rows (key, copy_no, polluter, attr, old, new)."""
    return dirty.select(key, "copy_no", F.inline("log"))


def truth(dirty: DataFrame, key: str = "rid") -> DataFrame:
    """Adds ``changed`` (attributes that differ from the clean values) and ``corrupted``; later copies are corrupted."""
    attrs = [f.name for f in dirty.schema["clean"].dataType.fields]
    changed = F.filter(F.array(*[F.when(~F.col(a).eqNullSafe(F.col(f"clean.{a}")), F.lit(a)) for a in attrs]), lambda x: x.isNotNull())
    return dirty.withColumn("changed", changed).withColumn("corrupted", (F.size("changed") > 0) | (F.col("copy_no") > 0))


def diff(clean: DataFrame, dirty: DataFrame, attrs: list[str], key: str = "rid") -> DataFrame:
    """Rows (key, attr, state) from two tables: 'changed' cells, 'deleted' and 'added' records."""
    a = clean.select(F.col(key).alias("k"), F.struct(*attrs).alias("was"))
    b = dirty.select(F.col(key).alias("k2"), F.struct(*attrs).alias("now"))
    both = a.join(b, F.col("k") == F.col("k2"), "full_outer")
    cells = [F.when(~F.col(f"was.{x}").eqNullSafe(F.col(f"now.{x}")), F.struct(F.lit(x).alias("attr"), F.lit("changed").alias("state"))) for x in attrs]
    whole = F.array(F.struct(F.lit(None).cast("string").alias("attr"), F.when(F.col("now").isNull(), "deleted").otherwise("added").alias("state")))
    found = F.when(F.col("was").isNull() | F.col("now").isNull(), whole).otherwise(F.filter(F.array(*cells), lambda x: x.isNotNull()))
    return both.select(F.coalesce("k", "k2").alias(key), F.inline(found))
