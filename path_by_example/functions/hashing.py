"""Deterministic numbers from values: a retried task draws what it drew before, and SQL can repeat it."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

BITS = 48


def hash_number(*parts: Column | str | int) -> Column:
    """48 bits of the MD5 of the parts joined by ``|``."""
    texts = [(p if isinstance(p, Column) else F.lit(p)).cast("string") for p in parts]
    return F.conv(F.substring(F.md5(F.concat_ws("|", *texts)), 1, 12), 16, 10).cast("long")


def duck_hash(expression: str) -> str:
    """The DuckDB text of ``hash_number`` over an expression that gives the joined parts."""
    return f"('0x' || substr(md5({expression}), 1, 12))::BIGINT"
