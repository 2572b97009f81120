"""Randomness that depends on keys alone: the same on every retry, partitioning and engine."""

from __future__ import annotations

import hashlib

from pyspark.sql import Column
from pyspark.sql import functions as F


def keyed_uniform(*parts: Column | str | int) -> Column:
    """A number in [0, 1): the first 13 hexadecimal digits of the MD5 of the parts, joined by bars, over 2 ** 52."""
    text = F.concat_ws("|", *[p.cast("string") if isinstance(p, Column) else F.lit(str(p)) for p in parts])
    return F.conv(F.substring(F.md5(text), 1, 13), 16, 10).cast("double") / float(1 << 52)


def uniform(*parts) -> float:
    """keyed_uniform() outside Spark."""
    return int(hashlib.md5("|".join(map(str, parts)).encode()).hexdigest()[:13], 16) / float(1 << 52)


def uniform_sql(*parts: str) -> str:
    """keyed_uniform() as DuckDB SQL; the parts are SQL expressions."""
    text = " || '|' || ".join(f"CAST({p} AS VARCHAR)" for p in parts)
    return f"(CAST(('0x' || substr(md5({text}), 1, 13))::UBIGINT AS DOUBLE) / {float(1 << 52)!r})"
