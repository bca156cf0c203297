"""Predicates on values rewritten to predicates on codes, so that filters run before anything is decoded."""

from __future__ import annotations

import math
import re

from pyspark.sql import Column
from pyspark.sql import functions as F

from tuplepack.functions.numeric import bucket_count


def on_dictionary(code: str, values: list, test) -> Column:
    """Codes whose value passes ``test`` (a Python predicate), evaluated once for each distinct value."""
    hits = [i for i, v in enumerate(values) if v is not None and test(v)]
    return F.col(code).isin(hits) if hits else F.lit(False)


def like(code: str, values: list, pattern: str) -> Column:
    rx = re.compile("".join(".*" if c == "%" else "." if c == "_" else re.escape(c) for c in pattern), re.S)
    return on_dictionary(code, values, lambda v: rx.fullmatch(v) is not None)


def between_on_buckets(bucket: str, lo: float, hi: float, err: float, low: float, high: float) -> tuple[Column, Column]:
    """(may hold, surely holds) for ``low <= value <= high`` on a bucketed column."""
    n = bucket_count(err)
    w = (hi - lo) / n or 1.0
    first, last = math.floor((low - lo) / w), math.floor((high - lo) / w)
    b = F.col(bucket)
    return (b >= first) & (b <= min(last, n - 1)), (b > first) & (b < last)
