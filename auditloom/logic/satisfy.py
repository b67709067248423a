"""Satisfiability by shrinking domain ranges, and natural formulas, rules and rule sets.

A conjunction is refuted when some attribute's range becomes empty. 'Unsatisfiable' answers are right;
rare 'satisfiable' ones are wrong (three values that must differ pairwise, two to choose from).
"""

from __future__ import annotations

import itertools
import math
from dataclasses import dataclass, field

from .formula import And, Atom, Formula, Rule, negate, to_dnf


@dataclass(frozen=True)
class Domain:
    """``values`` for a nominal attribute, else numbers from ``low`` to ``high`` (``step`` 1: whole numbers, 0: dense)."""

    values: tuple | None = None
    low: float = -math.inf
    high: float = math.inf
    step: float = 1.0
    nullable: bool = True


@dataclass
class Range:
    domain: Domain
    values: set | None = None
    low: float = 0.0
    high: float = 0.0
    barred: set = field(default_factory=set)
    may_null: bool = True
    may_value: bool = True

    @classmethod
    def of(cls, d: Domain) -> Range:
        return cls(d, set(d.values) if d.values is not None else None, d.low, d.high, set(), d.nullable)

    def empty(self) -> bool:
        return not self.may_null and (not self.may_value or self.blank())

    def blank(self) -> bool:
        """No value is left."""
        if self.values is not None:
            return not self.values
        if self.low > self.high:
            return True
        if self.domain.step and math.isfinite(self.low) and math.isfinite(self.high) and self.high - self.low < 64:
            n = int(math.floor((self.high - self.low) / self.domain.step)) + 1
            return all(self.low + i * self.domain.step in self.barred for i in range(n))
        return self.low == self.high and self.low in self.barred

    def single(self):
        if self.values is not None:
            return next(iter(self.values)) if len(self.values) == 1 else None
        return self.low if self.low == self.high else None

    def only(self, value) -> None:
        if self.values is not None:
            self.values &= {value}
        else:
            self.low, self.high = max(self.low, value), min(self.high, value)
            if value in self.barred:
                self.high = self.low - 1

    def bar(self, value) -> bool:
        if self.values is not None:
            had = value in self.values
            self.values.discard(value)
            return had
        had = value not in self.barred
        self.barred.add(value)
        while self.domain.step and self.low <= self.high and self.low in self.barred:
            self.low += self.domain.step
        while self.domain.step and self.low <= self.high and self.high in self.barred:
            self.high -= self.domain.step
        return had


def narrow(atoms: tuple[Atom, ...], domains: dict[str, Domain]) -> dict[str, Range] | None:
    """Ranges left by a conjunction of atoms, or None if it can't hold."""
    ranges = {a: Range.of(d) for a, d in domains.items()}
    equal: dict[str, str] = {a: a for a in domains}
    less: set[tuple[str, str]] = set()
    unlike: set[tuple[str, str]] = set()

    def find(a: str) -> str:
        while equal[a] != a:
            a = equal[a]
        return a

    for t in atoms:
        r = ranges[t.left]
        if t.sign == "isnull":
            r.may_value = False
            continue
        for name in t.attributes():
            ranges[name].may_null = False
        if t.sign == "isnotnull":
            continue
        if t.relational:
            if t.sign == "=":
                equal[find(t.left)] = find(t.right)
            elif t.sign == "<>":
                unlike.add((t.left, t.right))
            else:
                less.add((t.left, t.right) if t.sign == "<" else (t.right, t.left))
        elif t.sign == "=":
            r.only(t.right)
        elif t.sign == "<>":
            r.bar(t.right)
        elif t.sign == "<":
            r.high = min(r.high, t.right - r.domain.step if r.domain.step else math.nextafter(t.right, -math.inf))
        else:
            r.low = max(r.low, t.right + r.domain.step if r.domain.step else math.nextafter(t.right, math.inf))
    if any(r.empty() for r in ranges.values()):
        return None
    return ranges if _propagated(ranges, domains, find, less, unlike) else None


def _propagated(ranges: dict[str, Range], domains: dict[str, Domain], find, less: set, unlike: set) -> bool:
    """Tightens ranges along the links until nothing changes; False where one becomes empty."""
    groups: dict[str, list[str]] = {}
    for a in domains:
        groups.setdefault(find(a), []).append(a)
    order = {(find(a), find(b)) for a, b in less}
    nodes = {x for e in order for x in e}
    reach = set(order)
    for k, i, j in itertools.product(nodes, nodes, nodes):
        if (i, k) in reach and (k, j) in reach:
            reach.add((i, j))
    if any((x, x) in reach for x in nodes) or any(find(a) == find(b) for a, b in unlike):
        return False
    changed, sweeps = True, 0
    while changed and sweeps < 1000:
        changed, sweeps = False, sweeps + 1
        for members in groups.values():
            if len(members) > 1:
                rs = [ranges[m] for m in members]
                if rs[0].values is not None:
                    common = set.intersection(*(r.values for r in rs))
                    changed |= any(r.values != common for r in rs)
                    for r in rs:
                        r.values = set(common)
                else:
                    low, high, barred = max(r.low for r in rs), min(r.high for r in rs), set().union(*(r.barred for r in rs))
                    changed |= any((r.low, r.high) != (low, high) for r in rs)
                    for r in rs:
                        r.low, r.high, r.barred = low, high, set(barred)
        for a, b in less:
            x, y = ranges[a], ranges[b]
            step = max(x.domain.step, y.domain.step) if x.domain.step and y.domain.step else 0
            top = y.high - step if step else math.nextafter(y.high, -math.inf)
            low = x.low + step if step else math.nextafter(x.low, math.inf)
            if x.high > top:
                x.high, changed = top, True
            if y.low < low:
                y.low, changed = low, True
        for a, b in unlike:
            for x, y in ((ranges[a], ranges[b]), (ranges[b], ranges[a])):
                value = x.single()
                if value is not None and not x.may_null:
                    changed |= y.bar(value)
        if any(r.empty() for r in ranges.values()):
            return False
    return True


def satisfiable(f, domains: dict[str, Domain], max_terms: int = 10_000) -> bool:
    return any(narrow(t, domains) is not None for t in to_dnf(f, max_terms))


def satisfiable_exact(f, domains: dict[str, Domain]) -> bool:
    """By enumeration; for small finite domains."""
    names = sorted(f.attributes())

    def choices(d: Domain) -> list:
        values = list(d.values) if d.values is not None else [d.low + i * d.step for i in range(int((d.high - d.low) / d.step) + 1)]
        return values + ([None] if d.nullable else [])

    return any(f.holds(dict(zip(names, row, strict=True))) for row in itertools.product(*(choices(domains[n]) for n in names)))


def implies(a, b, domains: dict[str, Domain]) -> bool:
    return not satisfiable(And(a, negate(b)), domains)


def is_natural_formula(f, domains: dict[str, Domain], disjunct_redundancy: str = "semantic") -> bool:
    """Satisfiable throughout and without a part that adds nothing to the others."""
    if isinstance(f, Atom):
        return satisfiable(f, domains)
    if not f.parts or not all(is_natural_formula(p, domains, disjunct_redundancy) for p in f.parts):
        return False
    if f.kind == "all" and not satisfiable(f, domains):
        return False
    for i, p in enumerate(f.parts):
        rest = f.parts[:i] + f.parts[i + 1 :]
        if not rest:
            continue
        others = Formula(f.kind, rest)
        if f.kind == "all" or disjunct_redundancy == "literal":
            if implies(others, p, domains):
                return False
        elif implies(p, others, domains):
            return False
    return True


def is_natural_rule(r: Rule, domains: dict[str, Domain]) -> bool:
    """Natural sides that can hold together, and a premise that doesn't already imply the consequence."""
    return is_natural_formula(r.premise, domains) and is_natural_formula(r.consequence, domains) and satisfiable(And(r.premise, r.consequence), domains) and not implies(r.premise, r.consequence, domains)


def _pair_fits(a: Rule, b: Rule, domains: dict[str, Domain]) -> bool:
    if not implies(b.premise, a.premise, domains):
        return True
    if not satisfiable(And(b.premise, a.consequence, b.consequence), domains):
        return False
    return not implies(And(b.premise, a.consequence), b.consequence, domains)


def can_add(rules: list[Rule], r: Rule, domains: dict[str, Domain], mode: str = "pairwise") -> bool:
    """Whether the set stays natural. 'pairwise' checks pairs with implied premises; 'global' the whole set (exponential)."""
    if not is_natural_rule(r, domains):
        return False
    if mode == "global":
        known = [Formula("any", (negate(x.premise), x.consequence)) for x in rules]
        own = Formula("any", (negate(r.premise), r.consequence))
        return satisfiable(And(*known, own, r.premise), domains) and (not known or not implies(And(*known), own, domains))
    near = [x for x in rules if x.premise.attributes() & r.premise.attributes()]
    return all(_pair_fits(x, r, domains) and _pair_fits(r, x, domains) for x in near)


def is_natural_set(rules: list[Rule], domains: dict[str, Domain]) -> bool:
    return all(can_add(rules[:i], r, domains) for i, r in enumerate(rules))
