"""Queries of archives, streams, baselines and experiments."""

from __future__ import annotations

import tempfile

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tuplepack import experiments, metrics, workloads
from tuplepack.baselines import bayesnet, lossless, simple
from tuplepack.functions import predicates
from tuplepack.model import search
from tuplepack.model.net import Stop
from tuplepack.operators.profile import plan_columns
from tuplepack.plans import archive
from tuplepack.plans.archive import Options
from tuplepack.streaming import archive as streams
from tuplepack.workloads import table

QUERIES: dict = {}
SQL: dict[str, str] = {}
BRIEF = Stop(epochs=4)


def _add(name: str, query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql:
        SQL[name] = sql


def scratch(spark: SparkSession) -> str:
    """A folder for archives: below the shared checkpoint folder where one is named."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        import uuid

        return f"{named.rstrip('/')}/tuplepack-archives/{uuid.uuid4().hex}"
    return tempfile.mkdtemp(prefix="tuplepack-")


def archived(df: DataFrame, err: float | None = None, width: int = 1, experts: int = 1, opt: Options | None = None, kinds: dict | None = None, rows: int = 1000, stop: Stop = BRIEF) -> str:
    """Path of an archive of ``df`` by a briefly trained model; exactness never depends on the training."""
    plan = plan_columns(df, err, kinds)
    total = df.count()
    x = search.sample_codes(df, plan, rows, total, 42)
    model = search.train(x, plan, search.spec_of(plan, min(width, max(0, len(plan.modelled) - 1)), experts), opt, stop=stop)
    path = scratch(df.sparkSession)
    archive.compress(df, path, plan, model, opt)
    return path


TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")

for _t in TABLES:
    _add(f"roundtrip_{_t}", lambda s, d, t=_t: archive.decompress(s, archived(table(s, d, t))), f"SELECT * FROM {_t}")


def _mid(col: str, n: int) -> str:
    w = f"((max({col}) OVER () - min({col}) OVER ()) / {n})"
    return f"round(min({col}) OVER () + (least(floor(({col} - min({col}) OVER ()) / {w}), {n - 1}) + 0.5) * {w}, 6)"


def _int_mid(col: str, err: str) -> str:
    span = f"(max({col}) OVER () - min({col}) OVER ())"
    width = f"(2 * CAST(floor({err} * {span} + 1e-9) AS BIGINT) + 1)"
    return f"min({col}) OVER () + least((({col} - min({col}) OVER ()) // {width}) * {width} + {width} // 2, {span})"


def _lossy(name: str, doubles: list[str], err: float):
    def run(s: SparkSession, d: str) -> DataFrame:
        out = archive.decompress(s, archived(table(s, d, name), err, 2))
        return out.withColumns({c: F.round(c, 6) for c in doubles})

    return run


_add(
    "roundtrip_lossy_orders",
    _lossy("orders", ["o_totalprice"], 0.05),
    f"SELECT CAST({_int_mid('o_orderkey', '0.05')} AS BIGINT) AS o_orderkey, CAST({_int_mid('o_custkey', '0.05')} AS BIGINT) AS o_custkey, o_orderstatus, {_mid('o_totalprice', 10)} AS o_totalprice, "
    f"CAST(DATE '1970-01-01' + CAST({_int_mid('day', '0.05')} AS INTEGER) AS TIMESTAMP) AS o_orderdate, o_orderpriority FROM (SELECT *, CAST(date_diff('day', DATE '1970-01-01', CAST(o_orderdate AS DATE)) AS BIGINT) AS day FROM orders)",
)
_add(
    "roundtrip_lossy_part",
    _lossy("part", ["p_retailprice"], 0.01),
    f"SELECT CAST({_int_mid('p_partkey', '0.01')} AS BIGINT) AS p_partkey, p_name, p_brand, p_type, CAST(p_size AS INTEGER) AS p_size, {_mid('p_retailprice', 50)} AS p_retailprice FROM part",
)
_add("roundtrip_experts_part", lambda s, d: archive.decompress(s, archived(table(s, d, "part"), experts=2)), "SELECT * FROM part")
_add("roundtrip_grouped_part", lambda s, d: archive.decompress(s, archived(table(s, d, "part"), experts=2, opt=Options(layout="grouped", assign="gate"))), "SELECT * FROM part")
_add("roundtrip_unordered_part", lambda s, d: archive.decompress(s, archived(table(s, d, "part"), experts=2, opt=Options(layout="unordered"))), "SELECT * FROM part")
_add("roundtrip_sentinel_customer", lambda s, d: archive.decompress(s, archived(table(s, d, "customer"), opt=Options(categories="sentinel"))), "SELECT * FROM customer")
_add("roundtrip_projection", lambda s, d: archive.decompress(s, archived(table(s, d, "orders")), ["o_orderkey", "o_orderpriority"]), "SELECT o_orderkey, o_orderpriority FROM orders")


def _filtered(s: SparkSession, d: str) -> DataFrame:
    path = archived(table(s, d, "orders"))
    plan = archive.open_archive(s, path).plan
    i = [p.name for p in plan.modelled].index("o_orderpriority")
    return archive.decompress(s, path, where=predicates.on_dictionary(f"x_{i}", plan["o_orderpriority"].values, lambda v: v < "3"))


_add("roundtrip_filter", _filtered, "SELECT * FROM orders WHERE o_orderpriority < '3'")


def _tolerant(s: SparkSession, d: str) -> DataFrame:
    """Tolerance instead of buckets: every decoded value lies within the band."""
    df = table(s, d, "part").select("p_partkey", "p_size", "p_retailprice")
    path = archived(df, opt=Options(tolerance={"p_size": 4}))
    out = archive.decompress(s, path)
    both = df.join(out.select("p_partkey", F.col("p_size").alias("decoded")), "p_partkey")
    return both.select("p_partkey", (F.abs(F.col("p_size") - F.col("decoded")) <= 4).alias("ok"))


_add("tolerance_roundtrip", _tolerant, "SELECT p_partkey, true AS ok FROM part")


def _bounds(s: SparkSession, d: str) -> DataFrame:
    df = table(s, d, "customer")
    path = archived(df, {"c_acctbal": 0.01})
    row = df.agg(F.min("c_acctbal"), F.max("c_acctbal")).first()
    return metrics.error_bound_report(df, archive.decompress(s, path), "c_custkey", {"c_acctbal": 0.01}, {"c_acctbal": (row[0], row[1])}).select("col", "bound", "ok")


_add("error_bound_customer", _bounds, "SELECT 'c_acctbal' AS col, 0.01::DOUBLE AS bound, true AS ok")
_add("roundtrip_diff_nation", lambda s, d: metrics.roundtrip_diff(table(s, d, "nation"), archive.decompress(s, archived(table(s, d, "nation")))), "SELECT 0::BIGINT AS missing, 0::BIGINT AS extra")
_add("failure_profile_part", lambda s, d: metrics.failure_profile(s, archived(table(s, d, "part"))))


def _shared(s: SparkSession, d: str) -> DataFrame:
    """The shared output layer in each of its signal variants gives the same table back."""
    df = table(s, d, "part").drop("p_partkey")
    plan = plan_columns(df)
    x = search.sample_codes(df, plan, 800, df.count(), 42)
    out = None
    for kind in ("scalar", "masked", "onehot"):
        path = scratch(s)
        archive.compress(df, path, plan, search.train(x, plan, search.spec_of(plan, 1, 1, shared=kind), stop=BRIEF))
        row = metrics.roundtrip_diff(df, archive.decompress(s, path)).select(F.lit(kind).alias("signal"), "*")
        out = row if out is None else out.unionAll(row)
    return out


_add("shared_head_variants", _shared, "SELECT * FROM (VALUES ('scalar', 0::BIGINT, 0::BIGINT), ('masked', 0::BIGINT, 0::BIGINT), ('onehot', 0::BIGINT, 0::BIGINT)) t(signal, missing, extra)")

# Streams.


def _streamed(s: SparkSession, d: str) -> DataFrame:
    df = table(s, d, "events")
    parts, base = scratch(s), scratch(s)
    df.repartitionByRange(4, "event_id").write.mode("overwrite").parquet(parts)
    plan = plan_columns(df.where("event_id % 4 = 0"))
    x = search.sample_codes(df, plan, 1000, df.count(), 42)
    model = search.train(x, plan, search.spec_of(plan, 1, 1), stop=BRIEF)
    q = streams.compress_stream(streams.events_stream(s, parts, df.schema), f"{base}/archive", plan, model, f"{base}/checkpoint")
    q.awaitTermination()
    return streams.read_stream_archive(s, f"{base}/archive")


_add("stream_events_roundtrip", _streamed, "SELECT * FROM events")


def _stream_windows(s: SparkSession, d: str) -> DataFrame:
    """Windowed counts of the stream; files come in any order, so the watermark allows for the whole month."""
    df = table(s, d, "events")
    parts, base = scratch(s), scratch(s)
    df.repartitionByRange(3, "event_id").write.mode("overwrite").parquet(parts)
    stream = streams.deduplicated(streams.timed(streams.events_stream(s, parts, df.schema), delay="40 days"))
    out = f"{base}/windows"
    counts = streams.window_counts(stream).select("start", "event_type", "n")

    def keep(batch: DataFrame, i: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/batch={i}")

    counts.writeStream.outputMode("update").foreachBatch(keep).option("checkpointLocation", f"{base}/cp").trigger(availableNow=True).start().awaitTermination()
    last = s.read.parquet(out).groupBy("start", "event_type").agg(F.max_by("n", "batch").alias("n"))
    return last.select(F.date_format("start", "yyyy-MM-dd").alias("day"), "event_type", "n")


_add("stream_window_counts", _stream_windows, "SELECT strftime(time_bucket(INTERVAL 1 DAY, ts), '%Y-%m-%d') AS day, event_type, count(*) AS n FROM events GROUP BY 1, 2")

def _counters(s: SparkSession, d: str) -> DataFrame:
    """Running counts by user over the stream; the last row of each is its total."""
    from tuplepack.streaming import state

    df = table(s, d, "events")
    parts, base = scratch(s), scratch(s)
    df.repartitionByRange(3, "event_id").write.mode("overwrite").parquet(parts)
    out = f"{base}/counters"
    counters = state.key_counters(streams.events_stream(s, parts, df.schema))
    q = counters.writeStream.outputMode("update").foreachBatch(lambda b, i: b.write.mode("overwrite").parquet(f"{out}/batch={i}")).option("checkpointLocation", f"{base}/cp").trigger(availableNow=True).start()
    q.awaitTermination()
    return s.read.parquet(out).groupBy("user_id").agg(F.max("n").alias("n"), F.round(F.max("total"), 4).alias("total"))


_add("stream_key_counters", _counters, "SELECT user_id, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY 1")


def _packed(s: SparkSession, d: str) -> DataFrame:
    """Status bits of each customer group packed by an aggregate and unpacked by a table function."""
    from tuplepack.functions import packing

    packing.register(s)
    df = table(s, d, "orders").select(F.pmod("o_custkey", F.lit(10)).alias("g"), (F.col("o_orderstatus") == "F").cast("int").alias("bit"))
    df.groupBy("g").agg(packing.pack_bits("bit").alias("blob")).createOrReplaceTempView("tuplepack_packed")
    return s.sql("SELECT g, count(*) AS n, sum(bit) AS ones FROM tuplepack_packed, LATERAL unpack_bits(blob) GROUP BY g")


_add("packed_bits", _packed, "SELECT o_custkey % 10 AS g, count(*) AS n, CAST(sum(CASE WHEN o_orderstatus = 'F' THEN 1 ELSE 0 END) AS BIGINT) AS ones FROM orders GROUP BY 1")


def _full_training(s: SparkSession, d: str) -> DataFrame:
    """Loss by step of synchronous training on the whole table."""
    from tuplepack.model import distributed

    df = workloads.text_statistics(s, d).drop("doc_id")
    plan = plan_columns(df, 0.05)
    _, losses = distributed.fit_sync(df, plan, search.spec_of(plan, 1, 1), steps=8, parts=2)
    return s.createDataFrame([(i + 1, float(v)) for i, v in enumerate(losses)], "step long, loss double")


_add("full_data_training", _full_training)


def _trials(s: SparkSession, d: str) -> DataFrame:
    """A grid for each line number: widths up to it, experts up to the number of its return flags."""
    from tuplepack.functions import packing

    packing.register(s)
    most = table(s, d, "lineitem").groupBy(F.col("l_linenumber").cast("int").alias("line")).agg(F.count_distinct("l_returnflag").cast("int").alias("most"))
    most.createOrReplaceTempView("tuplepack_most")
    return s.sql("SELECT line, width, experts FROM tuplepack_most, LATERAL trial_grid(line, most)")


_add(
    "trial_grid",
    _trials,
    "WITH m AS (SELECT CAST(l_linenumber AS INTEGER) AS line, count(DISTINCT l_returnflag) AS most FROM lineitem GROUP BY 1), p AS (SELECT CAST(1 << i AS INTEGER) AS v FROM range(20) r(i)) "
    "SELECT line, 0 AS width, 1 AS experts FROM m UNION ALL SELECT line, w.v AS width, e.v AS experts FROM m JOIN p w ON w.v <= line JOIN p e ON e.v <= most",
)


# Baselines: their sizes have no SQL form.


def _rows(s: SparkSession, rows: list[tuple[str, float]]) -> DataFrame:
    return s.createDataFrame(rows, "measure string, value double")


_add("baseline_gzip_part", lambda s, d: _rows(s, [("bytes", float(lossless.gzip_size(table(s, d, "part"), scratch(s))))]))
_add("baseline_parquet_codecs", lambda s, d: _rows(s, [(c, float(lossless.parquet_size(table(s, d, "part"), scratch(s), c))) for c in ("uncompressed", "snappy", "gzip", "zstd", "lz4")]))


def _baseline(fn):
    def run(s: SparkSession, d: str) -> DataFrame:
        df = workloads.sparse_flags(s, d)
        return _rows(s, [(k, float(v)) for k, v in fn(df, plan_columns(df, 0.1)).items()])

    return run


_add("baseline_structure_learning", _baseline(bayesnet.compressed_size))
_add("baseline_dependency_tree", _baseline(simple.tree_outliers))
_add("baseline_representative_rows", _baseline(simple.representative_rows))
_add("baseline_kmeans_partition", lambda s, d: _rows(s, [(k, float(v)) for k, v in simple.kmeans_partition_size(workloads.parallel_lines(s, d), plan_columns(workloads.parallel_lines(s, d), 0.01), 2, 1, 1000, stop=BRIEF).items()]))
_add("baseline_pca", lambda s, d: _rows(s, [(f"component_{i + 1}", v) for i, v in enumerate(simple.pca_variance(workloads.text_statistics(s, d), ["n_chars", "n_spaces", "n_vowels", "n_digits", "n_upper", "n_lines", "n_words"], 3))]))

# Experiments, one query for each relation; `experiments` takes any parameters.

for _w in ("wide", "flags", "categorical", "numeric", "star"):
    _add(f"experiment_ratio_sweep_{_w}", lambda s, d, w=_w: experiments.ratio_sweep(s, d, scratch(s), (w,), rows=1500))
    _add(f"experiment_runtime_split_{_w}", lambda s, d, w=_w: experiments.runtime_split(s, d, scratch(s), (w,)))
    _add(f"experiment_ablation_{_w}", lambda s, d, w=_w: experiments.ablation(s, d, scratch(s), (w,), rows=1500))
for _w in ("numeric", "lines"):
    _add(f"experiment_partition_study_{_w}", lambda s, d, w=_w: experiments.partition_study(s, d, w, (1, 2, 4, 9)))
_add("experiment_search_trace", lambda s, d: experiments.search_trace(s, d, rows=(400, 1600), budget=5))
_add("experiment_sample_sweep", lambda s, d: experiments.sample_sweep(s, d, scratch(s), "text", (0.01, 0.05, 0.1, 0.5)))
