"""Column expressions that have the same value in any SQL engine with MD5."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def hex_number(text: Column, digits: int) -> Column:
    """The first hexadecimal digits of the text's MD5 as a number."""
    return F.conv(F.substring(F.md5(text), 1, digits), 16, 10).cast("long")


def row_id(*columns: Column) -> Column:
    """A 60-bit identifier of the values, the same wherever the row lies."""
    return hex_number(F.concat_ws("|", *[F.coalesce(c.cast("string"), F.lit("")) for c in columns]), 15)


def unit_draw(*keys: Column) -> Column:
    """A number in [0, 1) from 52 bits of the keys' digest."""
    return hex_number(F.concat_ws(":", *[k.cast("string") for k in keys]), 13) / F.lit(float(2**52))


def word_list(text: Column) -> Column:
    """Runs of letters, in lower case."""
    return F.regexp_extract_all(F.lower(F.coalesce(text, F.lit(""))), F.lit(r"(\p{L}+)"), 1)
