"""Random natural rule sets from a schema, and checks of declared rules on a table."""

from __future__ import annotations

import random

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StringType

from .formula import Atom, Formula, Rule
from .satisfy import Domain, can_add


def _atom(rng: random.Random, names: list[str], domains: dict[str, Domain], p_relational: float, p_null: float) -> Atom:
    a = rng.choice(names)
    d = domains[a]
    if rng.random() < p_null:
        return Atom(a, rng.choice(("isnull", "isnotnull")))
    if rng.random() < p_relational:
        alike = [b for b in names if b != a and (domains[b].values is None) == (d.values is None) and (d.values is None or set(d.values) & set(domains[b].values))]
        if alike:
            return Atom(a, rng.choice(("=", "<>") if d.values is not None else ("=", "<>", "<", ">")), rng.choice(alike), True)
    if d.values is not None:
        return Atom(a, rng.choice(("=", "=", "=", "<>")), rng.choice(d.values))
    return Atom(a, rng.choice(("<", ">")), round(rng.uniform(d.low, d.high)))


def domains_of(df: DataFrame, names: list[str] | None = None) -> dict[str, Domain]:
    """The domains that attributes have in ``df``, by one aggregate: the values of texts, whole numbers from the least to the greatest of the others.

    An attribute without any value gets an empty domain.
    """
    fields = (df.select(*names) if names else df).schema.fields
    texts = [f.name for f in fields if isinstance(f.dataType, StringType)]
    rest = [f.name for f in fields if f.name not in texts]
    row = df.agg(*[F.collect_set(n).alias(n) for n in texts], *[F.struct(F.min(F.floor(n)).alias("low"), F.max(F.ceil(n)).alias("high")).alias(n) for n in rest]).first()
    ends = {n: (0, -1) if row[n].low is None else (row[n].low, row[n].high) for n in rest}
    return {f.name: Domain(None, *map(float, ends[f.name])) if f.name in ends else Domain(tuple(sorted(row[f.name]))) for f in fields}


def estimated_share(f, domains: dict[str, Domain], p_null: float = 0.02) -> float:
    """Share of records that satisfy ``f`` if attributes are uniform and independent."""
    if isinstance(f, Formula):
        out = 1.0
        for p in f.parts:
            s = estimated_share(p, domains, p_null)
            out *= s if f.kind == "all" else 1 - s
        return out if f.kind == "all" else 1 - out
    d = domains[f.left]
    if f.sign in ("isnull", "isnotnull"):
        return p_null if f.sign == "isnull" else 1 - p_null
    if f.sign in ("=", "<>"):
        other = domains[f.right].values if f.relational else None
        kinds = max(len(d.values or ()), len(other or ())) or max(1.0, d.high - d.low + 1)
        return 1 / kinds if f.sign == "=" else 1 - 1 / kinds
    if f.relational:
        return 0.5
    below = min(1.0, max(0.0, (f.right - d.low) / max(1.0, d.high - d.low)))
    return below if f.sign == "<" else 1 - below


def _formula(rng: random.Random, names: list[str], domains: dict[str, Domain], atoms: int, depth: int, p_or: float, p_relational: float, p_null: float):
    if atoms == 1 or depth == 0:
        return _atom(rng, names, domains, p_relational, p_null)
    cut = rng.randint(1, atoms - 1)
    parts = tuple(_formula(rng, names, domains, n, depth - 1, p_or, p_relational, p_null) for n in (cut, atoms - cut))
    return Formula("any" if rng.random() < p_or else "all", parts)


def generate_rules(
    domains: dict[str, Domain], n_rules: int, max_depth: int = 2, max_atoms: int = 3, p_or: float = 0.2, p_relational: float = 0.1, p_null_atom: float = 0.02, seed: int = 42, max_tries: int = 100_000, max_share: float = 1.0
) -> list[Rule]:
    """Up to ``n_rules`` rules, each drawn until it keeps the set natural; the same for the same seed.

    Premises that about more than ``max_share`` of all records would satisfy are drawn again: the check of
    pairs sees no clash between two broad premises that merely overlap, and few records can keep both.
    """
    rng, rules, names = random.Random(seed), [], sorted(n for n, d in domains.items() if d.values or d.values is None and d.low <= d.high)
    for _ in range(max_tries if len(names) > 1 else 0):
        if len(rules) == n_rules:
            break
        target = rng.sample(names, 1)
        sources = [n for n in names if n not in target]
        premise = _formula(rng, sources, domains, rng.randint(1, max_atoms), max_depth, p_or, p_relational, p_null_atom)
        consequence = _formula(rng, target, domains, 1, 0, p_or, 0.0, p_null_atom)
        rule = Rule(f"r{len(rules):03d}", premise, consequence)
        if estimated_share(premise, domains) <= max_share and can_add(rules, rule, domains):
            rules.append(rule)
    return rules


def check_rules(df: DataFrame, rules: list[Rule]) -> DataFrame:
    """One row per rule: how often its premise holds and how often it is violated, in one pass over ``df``."""
    if not rules:
        return df.sparkSession.createDataFrame([], "rule_id string, premise_n long, violated_n long")
    sums = [F.struct(F.lit(r.id).alias("rule_id"), F.sum(F.when(r.premise.column(), 1).otherwise(0)).alias("premise_n"), F.sum(F.when(r.violated(), 1).otherwise(0)).alias("violated_n")) for r in rules]
    return df.agg(F.array(*sums).alias("r")).select(F.inline("r"))


def violations(df: DataFrame, rules: list[Rule], key: str = "rid") -> DataFrame:
    """Rows (key, rule_id) of violated rules."""
    hits = F.array(*[F.when(r.violated(), F.lit(r.id)) for r in rules])
    return df.select(key, F.explode(F.filter(hits, lambda x: x.isNotNull())).alias("rule_id"))
