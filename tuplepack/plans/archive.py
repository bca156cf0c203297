"""Compress and decompress.

An archive is a folder: ``data`` (Parquet), ``decoder.bin`` and, last, the gzipped manifest. A row of
``data`` is a block of up to BLOCK_ROWS tuples: ``n``, then packed byte strings (see
``functions.coding``): row ids ``row_id`` as steps, expert labels ``expert``, codes ``c_*``, failures
``f_*``; the escapes ``esc`` and fallback columns ``v_*`` as lists; and the range of each column's codes in ``stats``,
by which reads with ranges skip blocks.
"""

from __future__ import annotations

import gzip
import json
from dataclasses import dataclass, field
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tuplepack.functions import coding, methods, rowid
from tuplepack.model import fixedpoint
from tuplepack.model.fixedpoint import FixedModel
from tuplepack.operators import encode, failures
from tuplepack.plans import files
from tuplepack.plans.plan import TablePlan

MANIFEST = "manifest.json.gz"
LAYOUTS = ("auto", "labelled", "grouped", "unordered")
BLOCK_ROWS = 1 << 16
#: Bytes of fallback columns at which a block ends early.
BLOCK_BYTES = 8_000_000


@dataclass
class Options:
    """``layout``: a label with every tuple, or tuples grouped by expert with their positions, or grouped without
    order; 'auto' takes the smaller of the first two, measured on the whole table."""

    layout: str = "labelled"
    categories: str = "rank"  # or 'sentinel'
    assign: str = "cheapest"  # or 'gate'
    codec: str = "zstd"
    tolerance: dict = field(default_factory=dict)  # column: lattice steps that count as right (instead of buckets)


def model_input(x: list[np.ndarray], plan: TablePlan) -> tuple[np.ndarray, np.ndarray]:
    """(scalars in [0, 1], codes) of a batch; unknown codes enter as zero."""
    cols = plan.modelled
    if not cols:
        n = len(x[0]) if x else 0
        return np.zeros((n, 0)), np.zeros((n, 0), np.int64)
    codes = np.empty((len(x[0]), len(cols)), np.int64)
    for j, (v, p) in enumerate(zip(x, cols)):
        np.clip(v, 0, p.nodes - 1, out=codes[:, j])
    return codes / np.maximum([p.nodes - 1 for p in cols], 1), codes


def cards(plan: TablePlan) -> tuple[int, ...]:
    return tuple(0 if p.kind == "number" else max(2, p.nodes) for p in plan.modelled)


def encode_batch(x: list[np.ndarray], plan: TablePlan, model: FixedModel, opt: Options) -> tuple[np.ndarray, np.ndarray, list[np.ndarray]]:
    """(expert, codes, failures) of a batch: failures are taken against the integer decoder fed with the stored codes."""
    n, net = len(x[0]) if x else 0, model.mixture
    k = model.spec.code_width
    if model.spec.n_experts == 1:
        expert = np.zeros(n, np.int8)
        scalars = model_input(x, plan)[0] if k else None
    else:
        scalars, codes = model_input(x, plan)
        expert = (net.route(scalars) if opt.assign == "gate" else net.cheapest(scalars, codes)).astype(np.int8)
    stored = np.zeros((n, k), np.int64)
    wrong = [np.zeros(n, np.int64) for _ in plan.modelled]
    for e in range(model.spec.n_experts):
        rows = np.flatnonzero(expert == e) if model.spec.n_experts > 1 else slice(None)
        if n == 0 or model.spec.n_experts > 1 and not len(rows):
            continue
        if k:
            stored[rows] = np.round(net.experts[e].encode(scalars[rows]) * 10**model.digits).astype(np.int64)
        # without codes every row has the outputs of the first
        ones, logits = model.forward(stored[rows] if k else stored[:1], e)
        for j, p in enumerate(plan.modelled):
            v = x[j][rows].astype(np.int64)
            if p.kind == "number":
                wrong[j][rows] = failures.num_diff(fixedpoint.number_of(ones[j], p.nodes), v, opt.tolerance.get(p.name, 0))
            elif j in ones:
                wrong[j][rows] = failures.bin_xor(ones[j], v)
            elif not k:
                every = np.arange(-1, logits[j].shape[1])
                flat = np.repeat(logits[j], len(every), 0)
                table = failures.cat_rank(flat, every) if opt.categories == "rank" else failures.cat_sentinel(flat, every)
                wrong[j][rows] = table[np.minimum(v, len(every) - 1) + 1]
            elif opt.categories == "rank":
                wrong[j][rows] = failures.cat_rank(logits[j], v)
            else:
                wrong[j][rows] = failures.cat_sentinel(logits[j], v)
    return expert, stored, wrong


def decode_batch(expert: np.ndarray, stored: np.ndarray, wrong: dict[int, np.ndarray], plan: TablePlan, model: FixedModel, opt: Options) -> dict[int, np.ndarray]:
    """Codes of the columns that ``wrong`` has failures for; only their heads are evaluated."""
    n = len(expert)
    k = model.spec.code_width
    out = {j: np.zeros(n, np.int64) for j in wrong}
    for e in range(model.spec.n_experts):
        rows = np.flatnonzero(expert == e) if model.spec.n_experts > 1 else slice(None)
        if n == 0 or model.spec.n_experts > 1 and not len(rows):
            continue
        ones, logits = model.forward(stored[rows] if k else stored[:1], e, set(wrong))
        for j, f in wrong.items():
            p, f = plan.modelled[j], f[rows]
            if p.kind == "number":
                out[j][rows] = fixedpoint.number_of(ones[j], p.nodes) + f
            elif j in ones:
                out[j][rows] = failures.bin_unxor(ones[j], f)
            elif not k:
                every = np.arange(-1, logits[j].shape[1] + 1)
                flat = np.repeat(logits[j], len(every), 0)
                table = failures.cat_unrank(flat, every) if opt.categories == "rank" else failures.cat_unsentinel(flat, every)
                out[j][rows] = table[f + 1]
            elif opt.categories == "rank":
                out[j][rows] = failures.cat_unrank(logits[j], f)
            else:
                out[j][rows] = failures.cat_unsentinel(logits[j], f)
    return out


def packed_size(expert, stored, wrong, model: FixedModel) -> dict[str, int]:
    """Bytes that these rows take as blocks, by part; what the search minimises."""
    out = {"decoder": len(model.to_bytes()), "codes": 0, "failures": 0, "mapping": 0}
    k = stored.shape[1]
    for i in range(0, len(expert), BLOCK_ROWS):
        s = slice(i, i + BLOCK_ROWS)
        sizes = [len(b) for b in coding.pack([*stored[s].T, *(f[s] for f in wrong), *([expert[s]] if model.spec.n_experts > 1 else [])])]
        out["codes"] += sum(sizes[:k])
        out["failures"] += sum(sizes[k : k + len(wrong)])
        out["mapping"] += sum(sizes[k + len(wrong) :])
    return out


def measured_size(df: DataFrame, plan: TablePlan, model: FixedModel, opt: Options) -> dict[str, int]:
    """``packed_size`` of a whole table, block by block where its rows are."""
    coded = coded_rows(df, plan)
    n, parts, schema = len(plan.modelled), ("codes", "failures", "mapping"), coded.schema
    sent = df.sparkSession.sparkContext.broadcast((plan, model, opt))

    def run(it):
        plan, model, opt = sent.value
        for t in _Blocks(schema, plan).tables(it):
            sizes = packed_size(*encode_batch(_ints(t, 1, 1 + n), plan, model, opt), model)
            yield pa.RecordBatch.from_arrays([pa.array([sizes[c]], pa.int64()) for c in parts], names=list(parts))

    with methods.compiled(df.sparkSession):
        r = coded.mapInArrow(run, "codes long, failures long, mapping long").agg(*[F.sum(c).alias(c) for c in parts]).first()
    return {"decoder": len(model.to_bytes()), **{c: r[c] or 0 for c in parts}}


def choose_digits(x: list[np.ndarray], plan: TablePlan, net, opt: Options, first: int = 8) -> FixedModel:
    """Cut the codes byte by byte from ``first`` bytes while the total falls; widths whose sums would leave the exact range are passed over.

    A last cut leaves one decimal, half a byte: enough where columns have few buckets.
    """
    best, least = None, None
    for digits in [*(fixedpoint.digits_of(n) for n in range(first, 0, -1)), 1]:
        try:
            model = fixedpoint.freeze(net, digits)
        except OverflowError:
            continue
        total = sum(packed_size(*encode_batch(x, plan, model, opt), model).values())
        if least is not None and total >= least:
            break
        best, least = model, total
        if not net.spec.code_width:
            break
    return best


#: Escaped values by column, in row order; where they stand is told by the codes. No values: all of them are null.
_ESC = T.ArrayType(T.StructType([T.StructField("i", T.IntegerType()), T.StructField("v", T.ArrayType(T.StringType()))]))


def _escaped(x: np.ndarray, p) -> np.ndarray:
    """Rows whose code says that the value itself is stored."""
    return np.flatnonzero(x == (len(p.values) if p.kind == "head" else -1))


def _code_type(nodes: int) -> str:
    return "byte" if nodes < 1 << 7 else "short" if nodes < 1 << 15 else "int" if nodes < 1 << 31 else "long"


def coded_rows(df: DataFrame, plan: TablePlan) -> DataFrame:
    """``row_id``, codes ``x_*`` as narrow integers, escapes ``esc`` (null without) and fallback columns of a table."""
    coded = encode.encode_table(rowid.attach(df, "__row_id"), plan, ["__row_id", *plan.fallback])
    n = len(plan.modelled)
    # escapes are few: one column of (column number, value as text) instead of a column each
    esc = F.lit(None).cast("array<struct<i: int, v: string>>")
    if n:
        every = F.array(*[F.struct(F.lit(i).alias("i"), F.col(f"e_{i}").cast("string").alias("v")) for i in range(n)])
        esc = F.when(reduce(lambda a, b: a | b, [F.col(f"e_{i}").isNotNull() for i in range(n)]), F.filter(every, lambda e: e["v"].isNotNull()))
    return coded.select(F.col("__row_id").alias("row_id"), *[F.col(f"x_{i}").cast(_code_type(p.nodes + 1)) for i, p in enumerate(plan.modelled)], esc.alias("esc"), *[F.col(f"`{c}`") for c in plan.fallback])


class _Blocks:
    """Packs rows, given as tables of row ids, [codes and failures,] escapes and fallback columns, into rows of ``data``."""

    def __init__(self, schema: T.StructType, plan: TablePlan):
        self.names, self.plan, self.fallback = schema.names, plan, len(plan.fallback)

    def escapes(self, esc: pa.ListArray, x: list[np.ndarray]) -> pa.Array:
        size = np.asarray(esc.value_lengths().fill_null(0), np.int64)
        items = esc.flatten()
        row, col, value = np.repeat(np.arange(len(esc)), size), items.field("i").to_numpy(zero_copy_only=False), items.field("v")
        which, lists = [], []
        for i, p in enumerate(self.plan.modelled):
            at = _escaped(x[i], p)
            if len(at):
                mine = np.flatnonzero(col == i)
                take = np.full(len(at), -1)
                take[np.searchsorted(at, row[mine])] = mine
                which.append(i)
                lists.append(value.take(pa.array(take, mask=take < 0)) if len(mine) else value.slice(0, 0))
        offsets = pa.array(np.concatenate(([0], np.cumsum([len(v) for v in lists]))).astype(np.int32))
        flat = pa.concat_arrays(lists) if lists else pa.array([], pa.string())
        return pa.StructArray.from_arrays([pa.array(which, pa.int32()), pa.ListArray.from_arrays(offsets, flat.cast(pa.string()))], names=["i", "v"])

    def row(self, t: pa.Table, packed: dict[str, np.ndarray], x: list[np.ndarray]) -> pa.RecordBatch:
        n = t.num_rows
        blobs = dict(zip(packed, coding.pack(list(packed.values()))))
        m = t.num_columns - self.fallback
        esc = t.column(m - 1).combine_chunks()
        one = lambda values: pa.ListArray.from_arrays(pa.array([0, len(values)], pa.int32()), values)
        cols = {"n": pa.array([n], pa.int32()), "stats": pa.array([_stats(x)], pa.binary()), "esc": one(self.escapes(esc, x))}
        cols |= {c: pa.array([b], pa.binary()) for c, b in blobs.items()}
        names = [x for x in self.names if x not in cols]
        for c, k in zip(names, range(m, t.num_columns)):
            cols[c] = one(t.column(k).combine_chunks())
        return pa.RecordBatch.from_arrays([cols[c] for c in self.names], names=self.names)

    def tables(self, it, key: int | None = None):
        """Tables of a block each; with ``key`` a block ends where that column's value changes."""
        held, rows, size = [], 0, 0
        for b in it:
            cuts = [0, b.num_rows]
            if key is not None and b.num_rows:
                v = b.column(key).to_numpy(zero_copy_only=False)
                cuts = [0, *(np.flatnonzero(v[1:] != v[:-1]) + 1).tolist(), b.num_rows]
                if held and held[-1].column(key)[0].as_py() != v[0]:
                    yield pa.Table.from_batches(held)
                    held, rows, size = [], 0, 0
            for k, (lo, hi) in enumerate(zip(cuts, cuts[1:])):
                if k and held:
                    yield pa.Table.from_batches(held)
                    held, rows, size = [], 0, 0
                per = sum(b.column(c).nbytes for c in range(b.num_columns - self.fallback, b.num_columns)) / max(b.num_rows, 1)
                while lo < hi:
                    room = max(1, min(BLOCK_ROWS - rows, int((BLOCK_BYTES - size) / per) if per else BLOCK_ROWS))
                    piece = b.slice(lo, min(room, hi - lo))
                    held.append(piece)
                    lo, rows, size = lo + piece.num_rows, rows + piece.num_rows, size + per * piece.num_rows
                    if rows >= BLOCK_ROWS or per and size + per > BLOCK_BYTES:
                        yield pa.Table.from_batches(held)
                        held, rows, size = [], 0, 0
        if held:
            yield pa.Table.from_batches(held)


def _data_schema(source: DataFrame, plan: TablePlan, model: FixedModel, order: bool) -> T.StructType:
    by = {f.name: f for f in source.schema}
    blobs = (["row_id"] if order else []) + (["expert"] if model.spec.n_experts > 1 else []) + [f"c_{i}" for i in range(model.spec.code_width)] + [f"f_{i}" for i in range(len(plan.modelled))]
    fields = [T.StructField("n", T.IntegerType()), *[T.StructField(c, T.BinaryType()) for c in blobs], T.StructField("stats", T.BinaryType()), T.StructField("esc", _ESC)]
    return T.StructType(fields + [T.StructField(f"v_{j}", T.ArrayType(by[c].dataType)) for j, c in enumerate(plan.fallback)])


def _ints(t: pa.Table, lo: int, hi: int) -> list[np.ndarray]:
    return [t.column(i).to_numpy() for i in range(lo, hi)]


def encoded_blocks(df: DataFrame, plan: TablePlan, model: FixedModel, opt: Options, order: bool) -> DataFrame:
    """The rows of ``data`` of a table whose tuples stay in their order; no shuffle of tuples."""
    coded = coded_rows(df, plan)
    n = len(plan.modelled)
    schema = _data_schema(coded, plan, model, order)
    sent = df.sparkSession.sparkContext.broadcast((plan, model, opt))

    def run(it):
        plan, model, opt = sent.value
        blocks = _Blocks(schema, plan)
        for t in blocks.tables(it):
            x = _ints(t, 1, 1 + n)
            expert, stored, wrong = encode_batch(x, plan, model, opt) if n else (np.zeros(t.num_rows, np.int8), np.zeros((t.num_rows, 0), np.int64), [])
            yield blocks.row(t, _streams(t.column(0).to_numpy() if order else None, expert if model.spec.n_experts > 1 else None, stored, wrong), x)

    return coded.mapInArrow(run, schema)


def _stats(x: list[np.ndarray]) -> bytes:
    return np.array([(v.min(), v.max()) for v in x], "<i8").tobytes()


def _streams(row_id, expert, stored, wrong) -> dict[str, np.ndarray]:
    out = {} if row_id is None else {"row_id": np.diff(row_id, prepend=0)}
    out |= {} if expert is None else {"expert": expert}
    return out | {f"c_{i}": stored[:, i] for i in range(stored.shape[1])} | {f"f_{i}": f for i, f in enumerate(wrong)}


def encoded_rows(df: DataFrame, plan: TablePlan, model: FixedModel, opt: Options) -> DataFrame:
    """``expert``, ``row_id``, codes ``c_*``, codes of the columns ``x_*``, failures ``f_*``, escapes and fallback columns of every tuple."""
    coded = coded_rows(df, plan)
    n, k = len(plan.modelled), model.spec.code_width
    fields = [T.StructField("expert", T.ByteType()), T.StructField("row_id", T.LongType())]
    fields += [T.StructField(f"c_{i}", T.LongType()) for i in range(k)] + coded.schema.fields[1 : 1 + n] + [T.StructField(f"f_{i}", T.LongType()) for i in range(n)]
    schema = T.StructType(fields + coded.schema.fields[1 + n :])
    sent = df.sparkSession.sparkContext.broadcast((plan, model, opt))

    def run(it):
        plan, model, opt = sent.value
        for b in it:
            x = [b.column(1 + i).to_numpy(zero_copy_only=False) for i in range(n)]
            expert, stored, wrong = encode_batch(x, plan, model, opt)
            yield pa.RecordBatch.from_arrays([pa.array(expert, pa.int8()), b.column(0), *(pa.array(stored[:, i]) for i in range(k)), *b.columns[1 : 1 + n], *(pa.array(f) for f in wrong), *b.columns[1 + n :]], names=schema.names)

    return coded.mapInArrow(run, schema)


def grouped_blocks(df: DataFrame, plan: TablePlan, model: FixedModel, opt: Options, order: bool) -> DataFrame:
    """The rows of ``data`` with the tuples of each expert in blocks of their own: one shuffle by expert and id range,
    which spreads an expert that has most tuples over many tasks."""
    rows = encoded_rows(df, plan, model, opt).repartitionByRange("expert", "row_id").sortWithinPartitions("expert", "row_id")
    n, k = len(plan.modelled), model.spec.code_width
    schema = _data_schema(rows, plan, model, order)

    def run(it):
        blocks = _Blocks(schema, plan)
        for t in blocks.tables(it, 0):
            c, x, f = _ints(t, 2, 2 + k), _ints(t, 2 + k, 2 + k + n), _ints(t, 2 + k + n, 2 + k + 2 * n)
            stored = np.stack(c, 1) if k else np.zeros((t.num_rows, 0), np.int64)
            yield blocks.row(t, _streams(t.column(1).to_numpy() if order else None, t.column(0).to_numpy(), stored, f), x)

    return rows.mapInArrow(run, schema)


def mapping_bytes(df: DataFrame, plan: TablePlan, model: FixedModel, opt: Options) -> dict[str, int]:
    """Bytes of the mapping to experts in the two layouts that keep the order: labels, or positions of the groups."""
    rows = encoded_rows(df, plan, model, opt).select("expert", "row_id")

    def run(it):
        for b in it:
            expert, ids = (b.column(i).to_numpy(zero_copy_only=False) for i in range(2))
            label = len(coding.pack([expert])[0])
            index = sum(len(coding.pack([np.diff(ids[expert == e], prepend=0)])[0]) for e in np.unique(expert))
            yield pa.RecordBatch.from_arrays([pa.array([label]), pa.array([index])], names=["labelled", "grouped"])

    with methods.compiled(df.sparkSession):
        r = rows.mapInArrow(run, "labelled long, grouped long").agg(F.sum("labelled").alias("labelled"), F.sum("grouped").alias("grouped")).first()
    return {c: r[c] or 0 for c in ("labelled", "grouped")}


def compress(df: DataFrame, path: str, plan: TablePlan, model: FixedModel, opt: Options | None = None) -> None:
    """Write an archive of ``df``. One pass over the table; grouped layouts add one shuffle of tuples, 'auto' one more pass.

    Only the packed blocks are dealt anew, so that small tables get few files.
    """
    opt = opt or Options()
    if opt.layout not in LAYOUTS:
        raise ValueError(f"no layout {opt.layout}")
    spark = df.sparkSession
    single, layout = model.spec.n_experts == 1, opt.layout
    if layout == "auto":
        sizes = {"labelled": 0, "grouped": 1} if single or not plan.keep_order else mapping_bytes(df, plan, model, opt)
        layout = "unordered" if not plan.keep_order else min(sizes, key=sizes.get)
    order = layout != "unordered" and plan.keep_order
    make = encoded_blocks if single or layout == "labelled" else grouped_blocks
    files.delete(spark, f"{path}/{MANIFEST}")
    writer = make(df, plan, model, opt, order).hint("rebalance").write.mode("overwrite").option("compression", opt.codec)
    # ranges of packed bytes tell nothing, and footers would repeat whole blobs
    writer = writer.option("parquet.column.statistics.enabled", "false").option("parquet.statistics.truncate.length", "4").option("parquet.enable.dictionary", "false" if not plan.fallback else "true")
    with methods.compiled(spark):
        writer.parquet(f"{path}/data")
    files.put(spark, f"{path}/decoder.bin", model.to_bytes())
    manifest = {"plan": json.loads(plan.to_json()), "layout": layout, "categories": opt.categories, "tolerance": opt.tolerance, "version": 2}
    files.put(spark, f"{path}/{MANIFEST}", gzip.compress(json.dumps(manifest).encode(), 9, mtime=0))


@dataclass
class Archive:
    path: str
    plan: TablePlan
    model: FixedModel
    opt: Options


def open_archive(spark: SparkSession, path: str) -> Archive:
    m = json.loads(gzip.decompress(files.get(spark, f"{path}/{MANIFEST}")))
    plan = TablePlan.from_json(json.dumps(m["plan"]))
    model = FixedModel.from_bytes(files.get(spark, f"{path}/decoder.bin"))
    return Archive(path, plan, model, Options(m["layout"], m["categories"], tolerance=m["tolerance"]))


class BlockReader:
    """Turns rows of ``data`` back into tuples of the wanted modelled columns."""

    def __init__(self, a: Archive, wanted: list[int]):
        self.plan, self.model, self.opt, self.wanted = a.plan, a.model, a.opt, wanted
        self.k = a.model.spec.code_width if wanted else 0

    def columns(self, has) -> list[str]:
        return [c for c in ("row_id", *(["expert"] if self.wanted else []), *[f"c_{i}" for i in range(self.k)]) if c in has] + [f"f_{j}" for j in self.wanted]

    def codes(self, n: int, blobs: dict[str, bytes]) -> tuple[np.ndarray | None, dict[int, np.ndarray]]:
        """(row ids if stored, codes by column) of a block."""
        got = dict(zip(blobs, coding.unpack(list(blobs.values()), n)))
        ids = np.cumsum(got["row_id"]) if "row_id" in got else None
        if not self.wanted:
            return ids, {}
        expert = got.get("expert", np.zeros(n, np.int8))
        stored = np.stack([got[f"c_{i}"] for i in range(self.k)], 1) if self.k else np.zeros((n, 0), np.int64)
        return ids, decode_batch(expert, stored, {j: got[f"f_{j}"] for j in self.wanted}, self.plan, self.model, self.opt)


def _overlaps(stats: bytes, ranges: dict[int, tuple[int, int]]) -> bool:
    """Whether a block may have codes in all of the ranges."""
    span = np.frombuffer(stats, "<i8").reshape(-1, 2)
    return all(span[j, 0] <= hi and span[j, 1] >= lo for j, (lo, hi) in ranges.items())


def codes(spark: SparkSession, path: str, columns: list[str] | None = None, ranges: dict[str, tuple[int, int]] | None = None, data: list[str] | None = None) -> DataFrame:
    """``x_*``, ``e_*`` and fallback columns (and row ids) of an archive, for the wanted columns only.

    ``ranges``: inclusive ranges of codes by column; blocks without any such tuple are skipped whole, the
    others come whole. ``data``: data folders to read instead of the archive's own.
    """
    a = open_archive(spark, path)
    plan = a.plan
    wanted = [i for i, p in enumerate(plan.modelled) if columns is None or p.name in columns]
    keep = [c for c in plan.fallback if columns is None or c in columns]
    src = spark.read.parquet(*(data or [f"{path}/data"]))
    reader = BlockReader(a, wanted)
    blobs = reader.columns(set(src.columns))
    by = {f.name: f for f in src.schema}
    src = src.select("n", *blobs, "stats", "esc", *[f"v_{plan.fallback.index(c)}" for c in keep])
    at = {p.name: i for i, p in enumerate(plan.modelled)}
    limits = {at[c]: r for c, r in (ranges or {}).items()}
    kinds = [T.IntegerType() if plan.modelled[i].nodes < 1 << 31 else T.LongType() for i in wanted]
    item = T.ArrayType(T.StructType([T.StructField("i", T.IntegerType()), T.StructField("v", T.StringType())]))
    fields = [T.StructField("row_id", T.LongType())] if "row_id" in blobs else []
    fields += [T.StructField(f"x_{i}", k) for i, k in zip(wanted, kinds)] + ([T.StructField("esc", item)] if wanted else [])
    schema = T.StructType(fields + [T.StructField(c, by[f"v_{plan.fallback.index(c)}"].dataType.elementType) for c in keep])
    sent = spark.sparkContext.broadcast(reader)

    def run(it):
        reader, m = sent.value, len(blobs)
        for b in it:
            for r in range(b.num_rows):
                n = b.column(0)[r].as_py()
                if limits and not _overlaps(b.column(1 + m)[r].as_py(), limits):
                    continue
                ids, x = reader.codes(n, {c: b.column(1 + i)[r].as_py() for i, c in enumerate(blobs)})
                cols = [] if ids is None else [pa.array(ids)]
                cols += [pa.array(x[j].astype(np.int32 if isinstance(k, T.IntegerType) else np.int64)) for j, k in zip(wanted, kinds)]
                if wanted:
                    cols.append(_escapes(b.column(2 + m)[r].values, x, reader.plan, n))
                cols += [b.column(3 + m + i)[r].values for i in range(len(keep))]
                yield pa.RecordBatch.from_arrays(cols, names=schema.names)

    out = src.mapInArrow(run, schema)
    if not wanted:
        return out
    return out.withColumns({f"e_{i}": _escape(i, plan.modelled[i].spark_type) for i in wanted}).drop("esc")


def _escapes(entries: pa.StructArray, x: dict[int, np.ndarray], plan: TablePlan, n: int) -> pa.Array:
    """The escapes of a block's wanted columns as a list for each row, null where there are none."""
    rows, cols, values = [], [], []
    for k, i in enumerate(entries.field("i").to_pylist()):
        v = entries.field("v")[k].values
        if i in x and len(v):
            rows.append(_escaped(x[i], plan.modelled[i]))
            cols.append(np.full(len(v), i, np.int32))
            values.append(v)
    if not rows:
        return pa.nulls(n, pa.list_(pa.struct([("i", pa.int32()), ("v", pa.string())])))
    row = np.concatenate(rows)
    order = np.argsort(row, kind="stable")
    count = np.bincount(row, minlength=n)
    offsets = pa.array(np.concatenate(([0], np.cumsum(count))).astype(np.int32))
    items = pa.StructArray.from_arrays([pa.array(np.concatenate(cols)[order]), pa.concat_arrays(values).take(pa.array(order))], names=["i", "v"])
    return pa.ListArray.from_arrays(offsets, items, mask=pa.array(count == 0))


def _escape(i: int, spark_type: str) -> Column:
    """The escaped value of a column in this row, if it has one."""
    return F.when(F.col("esc").isNotNull(), F.get(F.filter("esc", lambda e: e["i"] == i), F.lit(0))["v"].cast(spark_type))


def decompress(spark: SparkSession, path: str, columns: list[str] | None = None, where: Column | None = None, with_row_id: bool = False, ordered: bool = False, ranges: dict[str, tuple[int, int]] | None = None, data: list[str] | None = None) -> DataFrame:
    """The table, or some of its columns. ``where`` is a predicate on codes (see ``functions.predicates``), tested before values are made.

    ``ranges`` skips blocks, see ``codes``; their tuples still need the predicate. Row order is the stored
    one; ``ordered`` sorts by row id.
    """
    a = open_archive(spark, path)
    rows = codes(spark, path, columns, ranges, data)
    if where is not None:
        rows = rows.where(where)
    if ordered:
        if "row_id" not in rows.columns:
            raise ValueError("this archive keeps no order")
        rows = rows.orderBy("row_id")
    if not with_row_id:
        return encode.decode_table(rows, a.plan, columns)
    ids = rows.withColumnRenamed("row_id", "__row_id")
    out = encode.decode_table(ids.withColumn("__row_id", F.col("__row_id")), TablePlan([*a.plan.columns, _row_id_plan()], a.plan.keep_order), None if columns is None else [*columns, "__row_id"])
    return out.withColumnRenamed("__row_id", "row_id")


def _row_id_plan():
    from tuplepack.plans.plan import ColumnPlan

    return ColumnPlan("__row_id", "fallback", "bigint")


def failure_counts(spark: SparkSession, path: str) -> DataFrame:
    """(col, n, wrong): tuples and failures of each modelled column of an archive."""
    a = open_archive(spark, path)
    names = [p.name for p in a.plan.modelled]
    right = [-1 if p.categorical and a.opt.categories == "sentinel" else 0 for p in a.plan.modelled]

    def run(it):
        for b in it:
            for r in range(b.num_rows):
                n = b.column(0)[r].as_py()
                f = coding.unpack([b.column(1 + i)[r].as_py() for i in range(len(names))], n)
                yield pa.RecordBatch.from_arrays([pa.array(names), pa.array([n] * len(names), pa.int64()), pa.array([int((v != k).sum()) for v, k in zip(f, right)], pa.int64())], names=["col", "n", "wrong"])

    src = spark.read.parquet(f"{path}/data").select("n", *[f"f_{i}" for i in range(len(names))])
    return src.mapInArrow(run, "col string, n long, wrong long").groupBy("col").agg(F.sum("n").alias("n"), F.sum("wrong").alias("wrong"))
