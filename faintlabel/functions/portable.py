"""Randomness that is the same in Spark, DuckDB and Python: the first 32 bits of an md5."""

from __future__ import annotations

import hashlib
import math

from pyspark.sql import Column
from pyspark.sql import functions as F

TWO32 = 4294967296.0


def py_int(*key) -> int:
    return int(hashlib.md5("|".join(map(str, key)).encode()).hexdigest()[:8], 16)


def py_uniform(*key) -> float:
    return py_int(*key) / TWO32


def _text(k) -> Column:
    return k.cast("string") if isinstance(k, Column) else F.lit(str(k))


def hash_int(*key) -> Column:
    return F.conv(F.substring(F.md5(F.concat_ws("|", *map(_text, key))), 1, 8), 16, 10).cast("long")


def uniform(*key) -> Column:
    """A double in [0, 1) for the |-joined key."""
    return hash_int(*key).cast("double") / F.lit(TWO32)


def normal(tag: str, *key) -> Column:
    """Box-Muller from two uniforms that are never 0."""
    a = (hash_int(f"{tag}1", *key) + 1).cast("double") / F.lit(TWO32 + 1)
    b = (hash_int(f"{tag}2", *key) + 1).cast("double") / F.lit(TWO32 + 1)
    return F.sqrt(F.lit(-2.0) * F.log(a)) * F.cos(F.lit(2 * math.pi) * b)


def sql_int(*key: str) -> str:
    """DuckDB text of hash_int; parts are SQL expressions, strings in quotes."""
    return "('0x' || substr(md5(" + " || '|' || ".join(f"({k})::VARCHAR" for k in key) + "), 1, 8))::BIGINT"


def sql_uniform(*key: str) -> str:
    return f"({sql_int(*key)})::DOUBLE / {TWO32:.1f}::DOUBLE"
