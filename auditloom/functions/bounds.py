"""One-sided confidence bounds left(p, n) and right(p, n) of a share, as columns, SQL text and floats.

Wilson, Wald, Agresti-Coull and Hoeffding bounds are closed forms. The exact binomial bound is found by
bisection on the binomial tail, for distinct (count, n) pairs only.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

KINDS = ("wilson", "wald", "agresti_coull", "hoeffding")


def normal_quantile(level: float) -> float:
    """Inverse of the normal distribution by bisection on erf."""
    low, high = -10.0, 10.0
    for _ in range(200):
        mid = (low + high) / 2
        low, high = (mid, high) if 0.5 * (1 + math.erf(mid / math.sqrt(2))) < level else (low, mid)
    return (low + high) / 2


@dataclass(frozen=True)
class Bounds:
    kind: str = "wilson"
    level: float = 0.95

    @property
    def z(self) -> float:
        return round(normal_quantile(self.level), 6)

    def sql(self, p: str, n: str, side: int) -> str:
        """SQL that both engines read; side is -1 (left) or 1 (right)."""
        z, sign = repr(self.z), "-" if side < 0 else "+"
        if self.kind == "wilson":
            body = f"(({p}) + {z}D * {z}D / (2 * ({n})) {sign} {z}D * sqrt(({p}) * (1 - ({p})) / ({n}) + {z}D * {z}D / (4 * ({n}) * ({n})))) / (1 + {z}D * {z}D / ({n}))"
        elif self.kind == "wald":
            body = f"({p}) {sign} {z}D * sqrt(({p}) * (1 - ({p})) / ({n}))"
        elif self.kind == "agresti_coull":
            q, m = f"((({p}) * ({n}) + {z}D * {z}D / 2) / (({n}) + {z}D * {z}D))", f"(({n}) + {z}D * {z}D)"
            body = f"{q} {sign} {z}D * sqrt({q} * (1 - {q}) / {m})"
        elif self.kind == "hoeffding":
            body = f"({p}) {sign} sqrt({math.log(1 / (1 - self.level))!r}D / (2 * ({n})))"
        else:
            raise ValueError(f"no closed form for {self.kind!r}")
        return f"least(1D, greatest(0D, {body}))"

    def duck(self, p: str, n: str, side: int) -> str:
        import re

        return re.sub(r"(?<=\d)D\b", "::DOUBLE", self.sql(p, n, side))

    def column(self, p: str, n: str, side: int) -> Column:
        return F.expr(self.sql(p, n, side))

    def value(self, p: float, n: float, side: int) -> float:
        """The same as a float; 'exact_binomial' too."""
        if n <= 0:
            return 0.0 if side < 0 else 1.0
        z, s = self.z, side
        if self.kind == "wilson":
            x = (p + z * z / (2 * n) + s * z * math.sqrt(p * (1 - p) / n + z * z / (4 * n * n))) / (1 + z * z / n)
        elif self.kind == "wald":
            x = p + s * z * math.sqrt(p * (1 - p) / n)
        elif self.kind == "agresti_coull":
            q, m = (p * n + z * z / 2) / (n + z * z), n + z * z
            x = q + s * z * math.sqrt(q * (1 - q) / m)
        elif self.kind == "hoeffding":
            x = p + s * math.sqrt(math.log(1 / (1 - self.level)) / (2 * n))
        elif self.kind == "exact_binomial":
            return exact_binomial(round(p * n), round(n), side, self.level)
        else:
            raise ValueError(self.kind)
        return min(1.0, max(0.0, x))


def exact_binomial(k: int, n: int, side: int, level: float) -> float:
    """The share at which k or more (left) or k or fewer (right) successes of n have probability 1 - level."""
    if side < 0 and k == 0:
        return 0.0
    if side > 0 and k == n:
        return 1.0
    counts = np.arange(k, n + 1) if side < 0 else np.arange(k + 1)
    logs = np.cumsum(np.log(np.arange(1, n + 1))) if n else np.zeros(0)
    fact = np.concatenate([[0.0], logs])
    choose = fact[n] - fact[counts] - fact[n - counts]
    low, high = 0.0, 1.0
    for _ in range(60):
        p = (low + high) / 2
        tail = np.exp(choose + counts * math.log(p) + (n - counts) * math.log1p(-p)).sum()
        up = tail < 1 - level if side < 0 else tail > 1 - level
        low, high = (p, high) if up else (low, p)
    return (low + high) / 2


def error_conf(dist: dict, n: float, observed, bounds: Bounds = Bounds()) -> float:
    """Confidence that ``observed`` is an error under a leaf's distribution (shares) of n instances."""
    top = max(dist.values(), default=0.0)
    p = dist.get(observed, 0.0)
    return 0.0 if n <= 0 or p >= top else max(0.0, bounds.value(top, n, -1) - bounds.value(p, n, 1))


def error_conf_sql(top: str, p: str, n: str, bounds: Bounds, duck: bool = False) -> str:
    side = bounds.duck if duck else bounds.sql
    zero = "0::DOUBLE" if duck else "0D"
    return f"CASE WHEN ({p}) >= ({top}) THEN {zero} ELSE greatest({zero}, {side(top, n, -1)} - {side(p, n, 1)}) END"


def min_inst(min_conf: float, bounds: Bounds = Bounds()) -> int:
    """Smallest size of a pure leaf in which an unseen class has at least ``min_conf``."""
    if bounds.kind == "wilson":
        guess = math.ceil(round(bounds.z**2 * (1 + min_conf) / (1 - min_conf), 9))
        return guess
    low, high = 1, 1
    while error_conf({"a": 1.0}, high, "b", bounds) < min_conf:
        low, high = high, high * 2
    while low < high:
        mid = (low + high) // 2
        low, high = (low, mid) if error_conf({"a": 1.0}, mid, "b", bounds) >= min_conf else (mid + 1, high)
    return low


def exp_error_conf(counts: dict, bounds: Bounds = Bounds(), floor: float = 0.0) -> float:
    """Expected error confidence of a leaf; values below ``floor`` count as nothing."""
    n = sum(counts.values())
    if n <= 0:
        return 0.0
    dist = {k: v / n for k, v in counts.items()}
    values = ((p, error_conf(dist, n, c, bounds)) for c, p in dist.items())
    return sum(p * v for p, v in values if v >= floor)


def pess_error(counts: dict, bounds: Bounds = Bounds("wilson", 0.75)) -> float:
    """Pessimistic error of a leaf: the upper bound of its share of minority instances."""
    n = sum(counts.values())
    return bounds.value(1 - max(counts.values()) / n, n, 1) if n else 0.0
