"""Text and hash expressions shared by index, extractors and corpora; all run in the JVM."""

from __future__ import annotations

import re

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Tokens are lower-cased runs of letters, digits, underscore and number sign.
SEPARATOR = r"[^\p{L}\p{N}_#]+"
SENTENCE = r"\n|(?<=[.!?])\s"


def tokens(text: Column) -> Column:
    return F.filter(F.split(F.lower(F.coalesce(text, F.lit(""))), SEPARATOR), lambda t: t != "")


def words_of(phrase: str) -> list[str]:
    """The tokens of a constant, on the driver, in order."""
    return [t for t in re.split(r"[^\w#]+", phrase.lower()) if t]


def sentences(text: Column) -> Column:
    return F.filter(F.split(F.coalesce(text, F.lit("")), SENTENCE), lambda s: F.trim(s) != "")


def h32(x: Column) -> Column:
    """First eight hexadecimal digits of md5 as a number; the same in other engines."""
    return F.conv(F.substring(F.md5(x), 1, 8), 16, 10).cast("long")


def sql_h32(x: str) -> str:
    """DuckDB twin of h32."""
    return f"('0x' || substr(md5({x}), 1, 8))::BIGINT"
