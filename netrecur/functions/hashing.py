"""A hash of texts by arithmetic that other engines can repeat."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def scattered(text: Column, part: int = 0) -> Column:
    """28 bits of the text's MD5; ``part`` 0 to 3 gives four different ones."""
    return F.conv(F.substring(F.md5(text.cast("string")), 1 + 7 * part, 7), 16, 10).cast("bigint")


def scattered_sql(text: str, part: int = 0) -> str:
    return f"CAST('0x' || substr(md5(CAST({text} AS VARCHAR)), {1 + 7 * part}, 7) AS BIGINT)"
