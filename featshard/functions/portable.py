"""Functions that give the same values in Spark, DuckDB and Python."""

from __future__ import annotations

import hashlib

from pyspark.sql import Column
from pyspark.sql import functions as F


def hash32(text: Column) -> Column:
    """First 8 hex digits of the text's md5, as BIGINT."""
    return F.conv(F.substring(F.md5(text.cast("string")), 1, 8), 16, 10).cast("bigint")


def hash32_duck(text: str) -> str:
    return f"(('0x' || substr(md5({text}), 1, 8))::BIGINT)"


def hash32_py(text: str) -> int:
    return int(hashlib.md5(text.encode()).hexdigest()[:8], 16)


def softplus(z: str) -> str:
    """ln(1 + exp(z)) that never overflows, in SQL both engines read."""
    return f"(greatest({z}, 0e0) + ln(1e0 + exp(-abs({z}))))"


def rounded(x: str, places: int = 6) -> str:
    """Rounded, with no negative zero."""
    return f"(round({x}, {places}) + 0e0)"
