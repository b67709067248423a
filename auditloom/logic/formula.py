"""Formulas over one record's attributes and their forms as columns, SQL, JSON and plain predicates.

Every comparison with a null operand is false, not unknown, so a formula and its complement split all rows.
"""

from __future__ import annotations

import itertools
import json
from collections.abc import Callable, Iterator
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Comparison signs of atoms; the last two test for null.
SIGNS = ("=", "<>", "<", ">", "isnull", "isnotnull")


@dataclass(frozen=True)
class Atom:
    """``left sign right``; ``right`` is a value, or an attribute's name where ``relational``."""

    left: str
    sign: str
    right: object = None
    relational: bool = False

    def sql(self) -> str:
        if self.sign == "isnull":
            return f"({self.left} IS NULL)"
        if self.sign == "isnotnull":
            return f"({self.left} IS NOT NULL)"
        right = self.right if self.relational else _literal(self.right)
        return f"coalesce({self.left} {self.sign} {right}, FALSE)"

    def column(self) -> Column:
        left = F.col(self.left)
        if self.sign == "isnull":
            return left.isNull()
        if self.sign == "isnotnull":
            return left.isNotNull()
        right = F.col(self.right) if self.relational else F.lit(self.right)
        compared = {"=": left == right, "<>": left != right, "<": left < right, ">": left > right}[self.sign]
        return F.coalesce(compared, F.lit(False))

    def holds(self, row: dict) -> bool:
        a = row[self.left]
        if self.sign in ("isnull", "isnotnull"):
            return (a is None) == (self.sign == "isnull")
        b = row[self.right] if self.relational else self.right
        if a is None or b is None:
            return False
        return {"=": a == b, "<>": a != b}[self.sign] if self.sign in ("=", "<>") else (a < b if self.sign == "<" else a > b)

    def attributes(self) -> set[str]:
        return {self.left, self.right} if self.relational else {self.left}


@dataclass(frozen=True)
class Formula:
    """A conjunction (``all``) or disjunction (``any``) of formulas and atoms."""

    kind: str
    parts: tuple

    def sql(self) -> str:
        return "(" + (" AND " if self.kind == "all" else " OR ").join(p.sql() for p in self.parts) + ")"

    def column(self) -> Column:
        join = (lambda a, b: a & b) if self.kind == "all" else (lambda a, b: a | b)
        return reduce(join, (p.column() for p in self.parts))

    def holds(self, row: dict) -> bool:
        return (all if self.kind == "all" else any)(p.holds(row) for p in self.parts)

    def attributes(self) -> set[str]:
        return set().union(*(p.attributes() for p in self.parts))


def And(*parts) -> Formula:
    return Formula("all", parts)


def Or(*parts) -> Formula:
    return Formula("any", parts)


@dataclass(frozen=True)
class Rule:
    id: str
    premise: object
    consequence: object

    def violated(self) -> Column:
        return self.premise.column() & negate(self.consequence).column()

    def violated_sql(self) -> str:
        return f"({self.premise.sql()} AND {negate(self.consequence).sql()})"

    def holds(self, row: dict) -> bool:
        return not self.premise.holds(row) or self.consequence.holds(row)


def predicates(formulas: list) -> Callable[[dict], tuple]:
    """One function of a record that gives what ``holds`` gives for each formula or rule, several times as fast: their text, compiled once."""
    values: list = []

    def text(f) -> str:
        if isinstance(f, Rule):
            return f"(not {text(f.premise)} or {text(f.consequence)})"
        if isinstance(f, Formula):
            return "(" + (" and " if f.kind == "all" else " or ").join([repr(f.kind == "all"), *map(text, f.parts)]) + ")"
        left = f"r[{f.left!r}]"
        if f.sign in ("isnull", "isnotnull"):
            return f"({left} is{' not' if f.sign == 'isnotnull' else ''} None)"
        values.append(f.right)
        right = f"r[{f.right!r}]" if f.relational else f"values[{len(values) - 1}]"
        return f"({left} is not None and {right} is not None and {left} {({'=': '==', '<>': '!='}).get(f.sign, f.sign)} {right})"

    return eval(f"lambda r: ({''.join(text(f) + ', ' for f in formulas)})", {"values": values})  # noqa: S307


def _literal(value: object) -> str:
    return "'" + value.replace("'", "''") + "'" if isinstance(value, str) else repr(value)


def negate(f):
    """The complement: true on exactly the rows where ``f`` is false, nulls included."""
    if isinstance(f, Formula):
        return Formula("any" if f.kind == "all" else "all", tuple(negate(p) for p in f.parts))
    a, b, rel = f.left, f.right, f.relational
    if f.sign in ("isnull", "isnotnull"):
        return Atom(a, "isnotnull" if f.sign == "isnull" else "isnull")
    missing = [Atom(a, "isnull")] + ([Atom(b, "isnull")] if rel else [])
    other = {"=": ("<>",), "<>": ("=",), "<": ("=", ">"), ">": ("=", "<")}[f.sign]
    return Or(*(Atom(a, s, b, rel) for s in other), *missing)


def to_dnf(f, max_terms: int = 10_000) -> list[tuple[Atom, ...]]:
    """Conjunctions of atoms of which ``f`` is the disjunction; raises beyond ``max_terms``."""

    def terms(g) -> Iterator[tuple[Atom, ...]]:
        if isinstance(g, Atom):
            yield (g,)
        elif g.kind == "any":
            for p in g.parts:
                yield from terms(p)
        else:
            for combo in itertools.product(*(list(terms(p)) for p in g.parts)):
                yield tuple(dict.fromkeys(a for part in combo for a in part))

    out = list(itertools.islice(terms(f), max_terms + 1))
    if len(out) > max_terms:
        raise ValueError(f"more than {max_terms} terms")
    return out


def to_json(f) -> str:
    def plain(g):
        if isinstance(g, Atom):
            return {"atom": [g.left, g.sign, g.right, g.relational]}
        return {g.kind: [plain(p) for p in g.parts]}

    return json.dumps(plain(f))


def from_json(text: str):
    def build(x):
        if "atom" in x:
            return Atom(*x["atom"])
        ((kind, parts),) = x.items()
        return Formula(kind, tuple(build(p) for p in parts))

    return build(json.loads(text))
