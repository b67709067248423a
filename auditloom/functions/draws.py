"""Random draws that are pure functions of a key: the same in every run, task retry and partitioning."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def draw(key: Column, stream: str, kind: str = "portable") -> Column:
    """Uniform in [0, 1). 'portable' takes 13 hex digits of md5 (equal in other engines), 'fast' takes xxhash64."""
    if kind == "fast":
        return F.pmod(F.xxhash64(key, F.lit(stream)), F.lit(1 << 52)) / F.lit(float(1 << 52))
    return F.conv(F.substring(F.md5(F.concat_ws("|", key.cast("string"), F.lit(stream))), 1, 13), 16, 10).cast("double") / F.lit(float(1 << 52))


def draw_sql(key: str, stream: str) -> str:
    """The portable draw as DuckDB SQL."""
    return f"(('0x' || substr(md5(concat_ws('|', CAST({key} AS VARCHAR), '{stream}')), 1, 13))::BIGINT / 4503599627370496.0::DOUBLE)"
