"""Codes: truncation by bytes and conversion to integers."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def decimal_digits(df: DataFrame, col: str, most: int = 15) -> DataFrame:
    """(digits): the smallest power of ten that makes every value whole."""
    v = F.col(col)
    text = F.regexp_replace(F.format_number(F.abs(v), most), ",", "")
    places = F.length(F.regexp_replace(F.regexp_extract(text, r"\.(\d*?)0*$", 1), "^$", ""))
    return df.agg(F.max(places).cast("long").alias("digits"))


def to_int(col, digits: int) -> Column:
    c = F.col(col) if isinstance(col, str) else col
    return F.round(c * F.lit(10**digits)).cast("long")


def to_real(col, digits: int) -> Column:
    c = F.col(col) if isinstance(col, str) else col
    return c / F.lit(float(10**digits))
