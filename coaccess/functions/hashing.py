"""Integers from md5 text, equal in Spark and DuckDB."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def md5_int(*parts, digits: int = 8) -> Column:
    """Non-negative integer from the first ``digits`` hex digits of md5('a|b|...')."""
    text = F.concat_ws("|", *[F.col(p).cast("string") if isinstance(p, str) else p for p in parts])
    return F.conv(F.substring(F.md5(text), 1, digits), 16, 10).cast("long")


def token_index(token: Column) -> Column:
    """60-bit index of a token: no vocabulary has to be built or shipped."""
    return F.conv(F.substring(F.md5(token), 1, 15), 16, 10).cast("long")


def duck_int(text: str, digits: int = 8) -> str:
    return f"CAST(('0x' || substr(md5({text}), 1, {digits})) AS BIGINT)"
