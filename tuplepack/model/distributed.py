"""Training on the whole table: synchronous data parallelism, a broadcast and a summed gradient a step."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tuplepack.model.net import Mixture, NetSpec
from tuplepack.operators import encode
from tuplepack.plans import archive
from tuplepack.plans.plan import TablePlan


def gradient_sums(coded: DataFrame, plan: TablePlan, net: Mixture, part: int = 0, parts: int = 1, sharpness: float = 4.0) -> tuple[int, float, np.ndarray]:
    """(rows, summed loss, summed gradient) over the rows of one hash part of the table.

    Each task adds up its own batches; what is shuffled is one gradient a task, keyed by weight number.
    """
    n = len(plan.modelled)
    cols = [f"x_{i}" for i in range(n)]
    src = coded.select(*cols) if parts == 1 else coded.where(F.pmod(F.xxhash64(*cols), F.lit(parts)) == part).select(*cols)
    sent = coded.sparkSession.sparkContext.broadcast((plan, net))

    def run(it):
        plan, net = sent.value
        total, rows, grad = 0.0, 0, None
        for b in it:
            for i in range(0, b.num_rows, 2048):
                s = b.slice(i, 2048)
                x, codes = archive.model_input([c.to_numpy(zero_copy_only=False) for c in s.columns], plan)
                loss, g = net.loss_and_grads(x, codes, sharpness=sharpness)
                flat = np.concatenate([v.ravel() for v in g]) * s.num_rows
                grad = flat if grad is None else grad + flat
                total += float(loss) * s.num_rows
                rows += s.num_rows
        if rows:
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(-2, len(grad), dtype=np.int32)), pa.array(np.concatenate(([rows, total], grad)))], names=["i", "v"])

    t = src.mapInArrow(run, "i int, v double").groupBy("i").agg(F.sum("v").alias("v")).toArrow().sort_by("i")
    size = sum(p.size for p in net.params())
    if not t.num_rows:
        return 0, 0.0, np.zeros(size)
    v = t.column("v").to_numpy()
    return int(v[0]), float(v[1]), v[2:]


def fit_sync(df: DataFrame, plan: TablePlan, spec: NetSpec, steps: int = 30, parts: int = 4, rate: float = 0.03, seed: int = 42) -> tuple[Mixture, list[float]]:
    """A mixture trained on all rows, and the mean loss of each step. A step reads one of ``parts`` hash parts in turn."""
    coded = encode.encode_table(df, plan).persist()
    net = Mixture(spec, seed)
    params = net.params()
    m = np.zeros(sum(p.size for p in params))
    v = np.zeros_like(m)
    losses = []
    try:
        for t in range(1, steps + 1):
            rows, loss, grad = gradient_sums(coded, plan, net, t % parts, parts, min(4.0, 0.5 + t / 8))
            if not rows:
                continue
            grad = grad / rows
            m += 0.1 * (grad - m)
            v += 0.01 * (grad * grad - v)
            step = rate * (1 - 0.99**t) ** 0.5 / (1 - 0.9**t) * m / (np.sqrt(v) + 1e-8)
            at = 0
            for p in params:
                p -= step[at : at + p.size].reshape(p.shape)
                at += p.size
            losses.append(loss / rows)
    finally:
        coded.unpersist()
    return net, losses
