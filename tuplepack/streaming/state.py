"""State across micro-batches: counters by key, drift of a ratio, and joins of streams with dictionaries."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout


def key_counters(stream: DataFrame, key: str = "user_id", value: str = "value") -> DataFrame:
    """(key, n, total): running counts and sums of each key, one row a micro-batch in which the key appears."""

    def update(k: tuple, frames, state: GroupState):
        n, total = state.get if state.exists else (0, 0.0)
        for f in frames:
            n += len(f)
            total += float(f[value].sum())
        state.update((n, total))
        yield pd.DataFrame({key: [k[0]], "n": [n], "total": [total]})

    kind = stream.schema[key].dataType.simpleString()
    return stream.select(key, value).groupBy(key).applyInPandasWithState(update, f"{key} {kind}, n long, total double", "n long, total double", "update", GroupStateTimeout.NoTimeout)


def drift_flags(segments: DataFrame, tuned: float, slack: float = 0.2) -> DataFrame:
    """(batch, ratio, drifted): segments of a streamed archive whose ratio is worse than the tuned one by ``slack``."""
    ratio = F.col("bytes") / F.greatest(F.col("raw"), F.lit(1))
    return segments.select("batch", ratio.alias("ratio"), (ratio > tuned * (1 + slack)).alias("drifted"))


def enrich(stream: DataFrame, table: DataFrame, key: str) -> DataFrame:
    """A stream joined with a dictionary table; the engine broadcasts the table if its size allows."""
    return stream.join(table, key, "left")


def matched(left: DataFrame, right: DataFrame, key: str, within: str = "1 hour") -> DataFrame:
    """Events of two watermarked streams (times ``ts`` and ``ts2``) of one key, the second within a time after the first."""
    return left.join(right, (left[key] == right[key]) & (F.col("ts2") >= F.col("ts")) & (F.col("ts2") <= F.col("ts") + F.expr(f"interval {within}")))
