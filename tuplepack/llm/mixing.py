"""Mixing sources to target weights by entropy balancing.

Among all document rates that give every source its target number of tokens, entropy balancing takes
the ones closest (in token-weighted relative entropy) to the base rate 1. The solution is an
exponential tilt, rate = min(cap, exp(lambda of the document's source)); the multipliers solve a
convex dual by Newton steps, each of which is one aggregation over all documents. Rates become whole
copies by stratified systematic rounding.
"""

from __future__ import annotations

import math

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tuplepack.llm import _common as C

WEIGHTS = (5.0, 2.0, 1.0)
TOTAL_SHARE = 1.5
CAP = 2.0
#: More sources than this are refused: their totals and multipliers are held by the driver.
MAX_SOURCES = 200_000
CELL_ROWS = 256
#: Shares of up to this many bins are broadcast, so that the documents are shuffled once, not twice.
BROADCAST_BINS = 500_000

WORD = r"[^\x20\x09-\x0D]+"


def sized(docs: DataFrame, text: str = "text") -> DataFrame:
    """``docs`` with ``size``, the number of words of the whole text (null: 0)."""
    return docs.withColumn("size", F.coalesce(F.expr(f"regexp_count({text}, r'{WORD}')"), F.lit(0)).cast("long"))


def fill_targets(sizes: dict, weights=WEIGHTS, share: float = TOTAL_SHARE, cap: float = CAP) -> dict:
    """Token targets by source: ``share`` of all sizes split by weight, none above ``cap`` times its source's size."""
    order = sorted((s for s in sizes if s is not None)) + ([None] if None in sizes else [])
    weight = {s: float(weights[i % len(weights)]) for i, s in enumerate(order)}
    left, open_, out = share * sum(sizes.values()), list(order), {}
    while open_:
        unit = left / sum(weight[s] for s in open_)
        over = [s for s in open_ if weight[s] * unit > cap * sizes[s]]
        if not over:
            out |= {s: weight[s] * unit for s in open_}
            break
        for s in over:
            out[s] = cap * sizes[s]
            left -= out[s]
        open_ = [s for s in open_ if s not in out]
    return out


def _rated(docs: DataFrame, lam: dict, cap: float) -> DataFrame:
    """``docs`` with their ``rate``; the multipliers (at most MAX_SOURCES rows) are broadcast."""
    columns = {"__s": pa.array(list(lam), pa.string()), "__lam": pa.array(list(lam.values()), pa.float64())}
    table = docs.sparkSession.createDataFrame(pa.table(columns))
    rate = F.least(F.lit(float(cap)), F.exp(F.coalesce("__lam", F.lit(-745.0))))
    return docs.join(F.broadcast(table), F.col("source").eqNullSafe(F.col("__s")), "left").withColumn("rate", rate).drop("__s", "__lam")


def balance(docs: DataFrame, targets: dict, cap: float = CAP, tol: float = 1e-9, max_steps: int = 100) -> dict:
    """Multiplier by source so that sum(size * min(cap, exp(lambda))) meets the targets.

    Each Newton step takes gradient and curvature of the dual from one distributed aggregation; the
    dual is separable by source, so its Hessian is diagonal. A step is limited to 2 in absolute value.
    """
    lam = {s: 0.0 for s in targets}
    todo = {s for s, t in targets.items() if t > 0}
    for s in targets:
        if s not in todo:
            lam[s] = -745.0
    for _ in range(max_steps):
        mass = F.col("size") * F.col("rate")
        sums = _rated(docs, lam, cap).groupBy("source").agg(F.sum(mass).alias("mass"))
        got = {r.source: r.mass or 0.0 for r in sums.collect()}
        worst = 0.0
        for s in todo:
            mass = got.get(s, 0.0)
            gap = targets[s] - mass
            worst = max(worst, abs(gap) / targets[s])
            if mass > 0:  # also the left derivative of the mass where the cap binds
                lam[s] = min(lam[s] + max(-2.0, min(2.0, gap / mass)), math.log(cap))
        if worst <= tol:
            break
    return lam


def with_copies(docs: DataFrame, lam: dict, cap: float = CAP, id_col: str = "doc_id") -> DataFrame:
    """``docs`` (with source, size) plus ``rate`` and whole ``copies``, whose tokens follow the rates source by source.

    Documents are binned by size within their source. Going down the bins, the number of copies of
    a bin is rounded with the error carried on; inside a bin, cells of some hundred documents take
    their share of it by systematic steps over the sizes. The order is by size and id hash, so
    reruns agree; rows that are equal in both may swap copies. No copies exceed ceil(cap).
    """
    spread = F.when(F.col("size") < 32, F.col("size")).otherwise(F.floor(F.log2("size") * 16).cast("long"))
    binned = _rated(docs, lam, cap).withColumn("__bin", spread).withColumn("__h", F.xxhash64(id_col))
    bins = binned.groupBy("source", "__bin").agg(F.count("*").alias("n"), F.sum("size").alias("tokens"), F.sum(F.col("size") * F.col("rate")).alias("want"))

    def carry(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("__bin", ascending=False)
        owed, per = 0.0, []
        for n, tokens, want in zip(pdf.n, pdf.tokens, pdf.want):
            owed += want
            k = min(max(round(owed * n / tokens), 0), int(cap * n)) if tokens else 0
            owed -= k * tokens / n
            per.append(k / n)
        return pdf.assign(per=per)[["source", "__bin", "n", "per"]]

    source_type = docs.schema["source"].dataType.simpleString()
    shares = C.settle(bins.groupBy("source").applyInPandas(carry, f"source {source_type}, __bin long, n long, per double"))
    if shares.count() <= BROADCAST_BINS:
        shares = F.broadcast(shares)
    celled = (
        binned.alias("d")
        .join(shares.alias("s"), F.col("d.source").eqNullSafe(F.col("s.source")) & (F.col("d.__bin") == F.col("s.__bin")))
        .select("d.*", "n", "per")
        .withColumn("__cell", F.pmod("__h", F.ceil(F.col("n") / CELL_ROWS)))
        .withColumn("__u", F.when(F.col("n") <= CELL_ROWS, F.lit(0.5)).otherwise(F.pmod(F.xxhash64("source", "__bin", "__cell"), F.lit(1 << 20)) / float(1 << 20)))
    )
    rank = F.row_number().over(Window.partitionBy("source", "__bin", "__cell").orderBy("size", "__h", id_col))
    copies = (F.floor(rank * F.col("per") + F.col("__u")) - F.floor((rank - 1) * F.col("per") + F.col("__u"))).cast("int")
    return celled.withColumn("copies", copies).drop("__bin", "__h", "n", "per", "__cell", "__u")


def mix(docs: DataFrame, weights=WEIGHTS, share: float = TOTAL_SHARE, cap: float = CAP, id_col: str = "doc_id", text: str = "text", carry: bool = False) -> tuple[DataFrame, dict, dict]:
    """(id, source, size, rate, copies) for every document, source sizes, targets; ``carry``: the row as ``row`` too.

    Null texts have size 0; documents of size 0 get a rate but any copies of them add no words; a null
    source is a source of its own; null and repeated ids are kept as rows; an empty table gives no rows.
    """
    names = [id_col, "source", "size"]
    full = sized(docs.select(id_col, "source", F.col(text).alias("__text"), *([F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row")] if carry else [])), "__text").drop("__text")
    table = C.settle(full.select(*names))
    sizes = {r.source: int(r.s) for r in table.groupBy("source").agg(F.sum("size").alias("s")).limit(MAX_SOURCES + 1).collect()}
    if len(sizes) > MAX_SOURCES:
        raise ValueError(f"more than {MAX_SOURCES} sources")
    targets = fill_targets(sizes, weights, share, cap)
    lam = balance(table, targets, cap)
    return with_copies(full if carry else table, lam, cap, id_col), sizes, targets


def op10_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = C.read_table(spark, sf_dir, "documents")
    mixed, sizes, targets = mix(docs)
    columns = {"s": pa.array(list(sizes), pa.string()), "source_size": pa.array(list(sizes.values()), pa.int64()), "target": pa.array([targets[s] for s in sizes], pa.float64())}
    info = spark.createDataFrame(pa.table(columns))
    return mixed.join(F.broadcast(info), F.col("source").eqNullSafe(F.col("s")), "left").select(
        "doc_id", "size", "source_size", "target", (F.col("copies") * F.col("size")).alias("taken"), "rate", "copies"
    )
