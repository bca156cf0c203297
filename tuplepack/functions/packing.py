"""Bits of a group as one value, and back: an aggregate and a table function for SQL users."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from tuplepack.operators.columnar import bitmap_pack, bitmap_unpack


@F.pandas_udf("binary")
def pack_bits(bits: pd.Series) -> bytes:
    """Run lengths of the bits of a group, in the order they arrive."""
    return bitmap_pack(bits.to_numpy(np.int8))


@F.udtf(returnType="pos: int, bit: int")
class UnpackBits:
    """The bits of a packed value, with their positions."""

    def eval(self, blob: bytes):
        for i, b in enumerate(bitmap_unpack(bytes(blob)).tolist()):
            yield i, b


@F.udtf(returnType="width: int, experts: int")
class TrialGrid:
    """Combinations of code widths 0, 1, 2, 4, ... and experts 1, 2, 4, ... up to the given ones."""

    def eval(self, most_width: int, most_experts: int):
        steps = lambda n: [1 << i for i in range(n.bit_length()) if 1 << i <= n]
        for w in [0, *steps(most_width)]:
            for e in steps(most_experts) if w else [1]:
                yield w, e


def register(spark: SparkSession) -> None:
    spark.udtf.register("unpack_bits", UnpackBits)
    spark.udtf.register("trial_grid", TrialGrid)
    spark.udf.register("pack_bits", pack_bits)
