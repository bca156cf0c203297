"""What the decoder gets wrong: ranks or sentinels of categories, flipped bits, differences of numbers.

Each has a numpy form for the pipeline and a column form for SQL users; both agree.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

SENTINEL = -1


def cat_rank(logits: np.ndarray, code: np.ndarray) -> np.ndarray:
    """Position of the true value when values are sorted by falling logit, ties by lower code; -1 becomes the last rank."""
    n, d = logits.shape
    known = (code >= 0) & (code < d)
    mine = logits[np.arange(n), np.where(known, code, 0)]
    above = (logits > mine[:, None]).sum(1)
    ties = ((logits == mine[:, None]) & (np.arange(d)[None, :] < code[:, None])).sum(1)
    return np.where(known, above + ties, d).astype(np.int64)


def cat_unrank(logits: np.ndarray, rank: np.ndarray) -> np.ndarray:
    """Value at a rank (inverse of ``cat_rank``)."""
    d = logits.shape[1]
    out = np.full(len(rank), -1, np.int64)
    top = np.flatnonzero(rank == 0)
    out[top] = logits[top].argmax(1)
    rest = np.flatnonzero((rank > 0) & (rank < d))
    if len(rest):
        order = np.argsort(-logits[rest], axis=1, kind="stable")
        out[rest] = order[np.arange(len(rest)), rank[rest]]
    return out


def cat_sentinel(logits: np.ndarray, code: np.ndarray) -> np.ndarray:
    """SENTINEL where the likeliest value is right, else the value itself (one past the last for unknown)."""
    return np.where(logits.argmax(1) == code, SENTINEL, np.where(code < 0, logits.shape[1], code)).astype(np.int64)


def cat_unsentinel(logits: np.ndarray, stored: np.ndarray) -> np.ndarray:
    return np.where(stored == SENTINEL, logits.argmax(1), np.where(stored >= logits.shape[1], -1, stored)).astype(np.int64)


def bin_xor(pred: np.ndarray, value: np.ndarray) -> np.ndarray:
    """1 where a bit was mispredicted; 2 for a value that is neither."""
    return np.where(value < 0, 2, pred ^ np.maximum(value, 0)).astype(np.int64)


def bin_unxor(pred: np.ndarray, stored: np.ndarray) -> np.ndarray:
    return np.where(stored == 2, -1, pred ^ stored).astype(np.int64)


def num_diff(pred: np.ndarray, value: np.ndarray, tolerance: int = 0) -> np.ndarray:
    """Actual minus predicted; 0 if within the tolerance (never for the escape code -1)."""
    d = value - pred
    return np.where((np.abs(d) <= tolerance) & (value >= 0), 0, d).astype(np.int64) if tolerance else d


# Column forms.


def rank_column(probabilities: Column, code: Column) -> Column:
    """``cat_rank`` over an array column; ``code`` counts from 0."""
    mine = F.element_at(probabilities, (code + 1).cast("int"))
    above = F.size(F.filter(probabilities, lambda p: p > mine))
    ties = F.size(F.filter(F.slice(probabilities, F.lit(1), code.cast("int")), lambda p: p == mine))
    return (above + ties).cast("long")


def sentinel_column(probabilities: Column, code: Column) -> Column:
    return F.when(rank_column(probabilities, code) == 0, F.lit(SENTINEL)).otherwise(code).cast("long")


def xor_column(pred: Column, value: Column) -> Column:
    return pred.cast("int").bitwiseXOR(value.cast("int")).cast("long")


def diff_column(pred: Column, value: Column, tolerance: int = 0) -> Column:
    d = (value - pred).cast("long")
    return F.when(F.abs(d) <= tolerance, F.lit(0)).otherwise(d).cast("long") if tolerance else d
