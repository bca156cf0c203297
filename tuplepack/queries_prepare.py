"""Queries of preparation, failures, codes, columnar codecs and dependencies."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tuplepack.baselines import bayesnet, fd, lossless
from tuplepack.functions import dictionary, numeric, predicates, sampling
from tuplepack.model import net
from tuplepack.operators import codes, columnar, experts, failures, profile
from tuplepack.plans.plan import ColumnPlan, TablePlan
from tuplepack.workloads import dependent_keys, table

QUERIES: dict = {}
SQL: dict[str, str] = {}


def _add(name: str, query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql:
        SQL[name] = sql


# Dictionaries.


def _codes_sql(source: str, cols: list[str], order: str, cover: str = "") -> str:
    parts = " UNION ALL ".join(f"SELECT '{c}' AS col, CAST({c} AS VARCHAR) AS value, count(*) AS n FROM {source} GROUP BY 2" for c in cols)
    head = f"f AS (SELECT *, coalesce(sum(n) OVER (PARTITION BY col ORDER BY n DESC, value ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS b, sum(n) OVER (PARTITION BY col) AS t FROM p)"
    keep = f"WHERE b < {cover} * t" if cover else ""
    return f"WITH p AS ({parts}), {head} SELECT col, value, n, row_number() OVER (PARTITION BY col ORDER BY {order}) - 1 AS code FROM f {keep}"


_add("dict_codes_lineitem", lambda s, d: dictionary.fit(table(s, d, "lineitem"), ["l_returnflag", "l_linestatus"]), _codes_sql("lineitem", ["l_returnflag", "l_linestatus"], "value"))
_add("dict_freq_order_orders", lambda s, d: dictionary.fit(table(s, d, "orders"), ["o_orderstatus", "o_orderpriority"], order="freq"), _codes_sql("orders", ["o_orderstatus", "o_orderpriority"], "n DESC, value"))
def _heads(s, d):
    found = dictionary.heads(table(s, d, "documents"), ["source", "lang"], 0.6)
    return s.createDataFrame([(c, v, n, k) for c, values in found.items() for k, (v, n) in enumerate(values)], "col string, value string, n long, code long")


_add("head_coverage_source", _heads, _codes_sql("documents", ["source", "lang"], "n DESC, value", "0.6"))
_add(
    "dict_encode_orders",
    lambda s, d: dictionary.encode(table(s, d, "orders"), "o_orderpriority", sorted(["1-URGENT", "2-HIGH", "3-MEDIUM", "4-NOT SPECIFIED", "5-LOW"]), "code").select("o_orderkey", "code"),
    "SELECT o_orderkey, dense_rank() OVER (ORDER BY o_orderpriority) - 1 AS code FROM orders",
)


def _dict_roundtrip(s: SparkSession, d: str) -> DataFrame:
    df = table(s, d, "part")
    values = dictionary.collect(dictionary.fit(df, ["p_name"]), 4096)["p_name"]
    return dictionary.decode(dictionary.encode(df, "p_name", values, "code"), "code", values, "name").select("p_partkey", "name")


_add("dict_roundtrip_part", _dict_roundtrip, "SELECT p_partkey, p_name AS name FROM part")

# Numbers.


def _ranges(s: SparkSession, d: str) -> DataFrame:
    cols = ["l_quantity", "l_extendedprice", "l_discount", "l_tax"]
    return s.createDataFrame([(c, lo + 0.0, hi) for c, (lo, hi) in numeric.fit_range(table(s, d, "lineitem"), cols).items()], "col string, lo double, hi double")


_add("minmax_lineitem", _ranges, " UNION ALL ".join(f"SELECT '{c}' AS col, min({c}) + 0.0 AS lo, max({c}) AS hi FROM lineitem" for c in ("l_quantity", "l_extendedprice", "l_discount", "l_tax")))


def _scaled(s: SparkSession, d: str) -> DataFrame:
    df = table(s, d, "orders")
    lo, hi = numeric.fit_range(df, ["o_totalprice"])["o_totalprice"]
    x = numeric.scale("o_totalprice", lo, hi)
    return df.select("o_orderkey", F.round(x, 9).alias("scaled"), F.round(numeric.unscale(x, lo, hi), 2).alias("back"))


_add(
    "scale_price",
    _scaled,
    "WITH r AS (SELECT min(o_totalprice) AS lo, max(o_totalprice) AS hi FROM orders) SELECT o_orderkey, round((o_totalprice - lo) / (hi - lo), 9) AS scaled, round((o_totalprice - lo) / (hi - lo) * (hi - lo) + lo, 2) AS back FROM orders, r",
)


def _bucket_sql(n: int) -> str:
    return f"CAST(least(greatest(floor((o_totalprice - lo) / ((hi - lo) / {n})), 0), {n - 1}) AS BIGINT)"


_PRICE = "r AS (SELECT min(o_totalprice) AS lo, max(o_totalprice) AS hi FROM orders)"
for _name, _err, _n in (("05", 0.005, 100), ("1", 0.01, 50), ("5", 0.05, 10), ("10", 0.1, 5)):

    def _quantized(s: SparkSession, d: str, err: float = _err) -> DataFrame:
        df = table(s, d, "orders")
        lo, hi = numeric.fit_range(df, ["o_totalprice"])["o_totalprice"]
        b = numeric.quantize("o_totalprice", lo, hi, err)
        return df.select("o_orderkey", b.alias("bucket"), F.round(numeric.bucket_midpoint(b, lo, hi, err), 6).alias("midpoint"))

    def _worst(s: SparkSession, d: str, err: float = _err) -> DataFrame:
        df = table(s, d, "orders")
        lo, hi = numeric.fit_range(df, ["o_totalprice"])["o_totalprice"]
        mid = numeric.bucket_midpoint(numeric.quantize("o_totalprice", lo, hi, err), lo, hi, err)
        return df.agg(F.round(F.max(F.abs(F.col("o_totalprice") - mid)) / F.lit(hi - lo), 6).alias("max_error"), (F.max(F.abs(F.col("o_totalprice") - mid)) <= F.lit(err * (hi - lo) * (1 + 1e-9))).alias("ok"))

    _mid = f"lo + ({_bucket_sql(_n)} + 0.5) * ((hi - lo) / {_n})"
    _add(f"quantize_{_name}pct_price", _quantized, f"WITH {_PRICE} SELECT o_orderkey, {_bucket_sql(_n)} AS bucket, round({_mid}, 6) AS midpoint FROM orders, r")
    _add(f"midpoint_error_{_name}pct", _worst, f"WITH {_PRICE} SELECT round(max(abs(o_totalprice - ({_mid}))) / any_value(hi - lo), 6) AS max_error, max(abs(o_totalprice - ({_mid}))) <= {_err} * any_value(hi - lo) * (1 + 1e-9) AS ok FROM orders, r")

_add(
    "lattice_price_cents",
    lambda s, d: table(s, d, "orders").select("o_orderkey", numeric.to_lattice("o_totalprice", "decimal", 2).alias("cents"), numeric.from_lattice(numeric.to_lattice("o_totalprice", "decimal", 2), "decimal", "double", 2).alias("back")),
    "SELECT o_orderkey, CAST(round(o_totalprice * 100) AS BIGINT) AS cents, o_totalprice AS back FROM orders",
)
_add("lattice_order_days", lambda s, d: table(s, d, "orders").select("o_orderkey", numeric.to_lattice("o_orderdate", "days").alias("day")), "SELECT o_orderkey, CAST(date_diff('day', DATE '1970-01-01', CAST(o_orderdate AS DATE)) AS BIGINT) AS day FROM orders")
_add("lattice_event_micros", lambda s, d: table(s, d, "events").select("event_id", numeric.to_lattice(F.col("ts").cast("timestamp"), "micros").alias("us")), "SELECT event_id, epoch_us(ts) AS us FROM events")
_add(
    "tolerance_prices",
    lambda s, d: table(s, d, "orders").agg(F.sum(numeric.within_tolerance(F.lit(250_000.0), F.col("o_totalprice"), 0.1, 0.0, 500_000.0).cast("long")).alias("right")),
    "SELECT CAST(sum(CASE WHEN abs(250000.0 - o_totalprice) <= 0.1 * 500000.0 THEN 1 ELSE 0 END) AS BIGINT) AS right FROM orders",
)

# Profiles.

_ORDERS = ["o_orderkey", "o_custkey", "o_orderstatus", "o_totalprice", "o_orderdate", "o_orderpriority"]
_add("profile_ndv", lambda s, d: profile.exact_ndv(table(s, d, "orders"), _ORDERS), " UNION ALL ".join(f"SELECT '{c}' AS col, count(DISTINCT {c}) AS ndv FROM orders" for c in _ORDERS))


def _kinds(s: SparkSession, d: str) -> DataFrame:
    rows = []
    for name in ("orders", "customer", "part", "lineitem", "documents"):
        rows += [(name, p.name, p.kind) for p in profile.plan_columns(table(s, d, name)).columns if p.kind in ("binary", "category")]
    return s.createDataFrame(rows, "tab string, col string, kind string")


_STRINGS = {"orders": ["o_orderstatus", "o_orderpriority"], "customer": ["c_name", "c_mktsegment"], "part": ["p_name", "p_brand", "p_type"], "lineitem": ["l_returnflag", "l_linestatus"], "documents": ["text", "lang", "source"]}
_add(
    "profile_kinds",
    _kinds,
    "SELECT tab, col, CASE WHEN ndv = 2 THEN 'binary' ELSE 'category' END AS kind FROM (" + " UNION ALL ".join(f"SELECT '{t}' AS tab, '{c}' AS col, count(DISTINCT {c}) AS ndv, count(*) AS n FROM {t}" for t, cs in _STRINGS.items() for c in cs) + ") WHERE ndv > 1 AND (ndv <= 64 OR ndv <= 0.05 * n)",
)
_add("onehot_part", lambda s, d: table(s, d, "part").select("p_partkey", *[(F.col("p_type") == t).cast("int").alias(f"is_{t.lower()}") for t in ("ECONOMY", "LARGE", "PROMO")]), "SELECT p_partkey, " + ", ".join(f"CAST(p_type = '{t}' AS INTEGER) AS is_{t.lower()}" for t in ("ECONOMY", "LARGE", "PROMO")) + " FROM part")


#: Columns of few values by table, and the width of the layer before the head; each table has one number besides.
_SHAPES = {"lineitem": (["l_returnflag", "l_linestatus", "l_linenumber", "l_quantity", "l_discount", "l_tax"], 8), "orders": (["o_orderstatus", "o_orderpriority"], 6), "part": (["p_brand", "p_type", "p_size"], 16)}


def _weights(s: SparkSession, d: str) -> DataFrame:
    rows = []
    for name, (columns, width) in _SHAPES.items():
        cards = (*table(s, d, name).agg(*[F.size(F.collect_set(c)) for c in columns]).first(), 0)
        rows.append((name, net.output_nodes(cards), net.head_weights(cards, width, False), net.head_weights(cards, width, True)))
    return s.createDataFrame(rows, "shape string, nodes long, plain long, shared long")


_add(
    "head_weight_counts",
    _weights,
    "WITH c AS (" + " UNION ALL ".join(f"SELECT '{t}' AS shape, {w} AS w, {d} AS d FROM {t}" for t, (cs, w) in _SHAPES.items() for d in [*[f"count(DISTINCT {c})" for c in cs], "0 * count(*)"]) + ") "
    "SELECT shape, CAST(sum(CASE WHEN d > 2 THEN d ELSE 1 END) AS BIGINT) AS nodes, CAST(max(w) * sum(CASE WHEN d > 2 THEN d ELSE 0 END) AS BIGINT) AS plain, CAST(max(w) * count(*) FILTER (d > 2) + (count(*) FILTER (d > 2) + 1) * max(d) AS BIGINT) AS shared FROM c GROUP BY shape",
)

# Failures against a fixed integer decoder of one code, k = o_orderkey mod 97.

_STATUS, _PRIORITY = ["F", "O", "P"], ["1-URGENT", "2-HIGH", "3-MEDIUM", "4-NOT SPECIFIED", "5-LOW"]
_W = {"status": [(3, 40), (-2, 200), (1, 90)], "priority": [(5, 0), (-1, 300), (2, 120), (0, 180), (2, 120)]}


def _decoded(s: SparkSession, d: str) -> DataFrame:
    k = F.pmod("o_orderkey", F.lit(97)).cast("long")
    df = dictionary.encode(dictionary.encode(table(s, d, "orders"), "o_orderstatus", _STATUS, "status"), "o_orderpriority", _PRIORITY, "priority")
    logits = {c: F.array(*[k * F.lit(w) + F.lit(b) for w, b in ws]) for c, ws in _W.items()}
    return df.select(
        "o_orderkey",
        failures.rank_column(logits["status"], F.col("status")).alias("status_rank"),
        failures.rank_column(logits["priority"], F.col("priority")).alias("priority_rank"),
        failures.sentinel_column(logits["status"], F.col("status")).alias("status_sentinel"),
        failures.xor_column((k * 3 - 140 >= 0).cast("int"), (F.col("o_totalprice") > 250_000).cast("int")).alias("large_xor"),
        failures.diff_column(F.floor((k * 26 + 100) / 1), F.pmod("o_custkey", F.lit(2600)).cast("long")).alias("customer_diff"),
        failures.diff_column(F.floor((k * 26 + 100) / 1), F.pmod("o_custkey", F.lit(2600)).cast("long"), 300).alias("customer_diff_tol"),
    )


def _rank_sql(col: str, values: list[str], ws) -> str:
    arms = []
    for v in range(len(values)):
        above = " + ".join(f"CASE WHEN {w} * k + {b} > {ws[v][0]} * k + {ws[v][1]}" + (f" OR {w} * k + {b} = {ws[v][0]} * k + {ws[v][1]}" if j < v else "") + " THEN 1 ELSE 0 END" for j, (w, b) in enumerate(ws) if j != v)
        arms.append(f"WHEN '{values[v]}' THEN {above}")
    return f"CAST(CASE {col} {' '.join(arms)} END AS BIGINT)"


_DIFF = "CAST(o_custkey % 2600 - (k * 26 + 100) AS BIGINT)"
_DECODED_SQL = (
    f"SELECT o_orderkey, {_rank_sql('o_orderstatus', _STATUS, _W['status'])} AS status_rank, {_rank_sql('o_orderpriority', _PRIORITY, _W['priority'])} AS priority_rank, "
    f"CASE WHEN {_rank_sql('o_orderstatus', _STATUS, _W['status'])} = 0 THEN -1 ELSE CASE o_orderstatus WHEN 'F' THEN 0 WHEN 'O' THEN 1 ELSE 2 END END::BIGINT AS status_sentinel, "
    f"CAST(xor(CASE WHEN k * 3 - 140 >= 0 THEN 1 ELSE 0 END, CASE WHEN o_totalprice > 250000 THEN 1 ELSE 0 END) AS BIGINT) AS large_xor, "
    f"{_DIFF} AS customer_diff, CASE WHEN abs({_DIFF}) <= 300 THEN 0 ELSE {_DIFF} END AS customer_diff_tol FROM (SELECT *, o_orderkey % 97 AS k FROM orders)"
)
_FIXED = {"fixed_decoder_rank": ["status_rank", "priority_rank"], "fixed_decoder_sentinel": ["status_sentinel"], "fixed_decoder_xor": ["large_xor"], "fixed_decoder_diff": ["customer_diff", "customer_diff_tol"]}
for _name, _cols in _FIXED.items():
    _add(_name, lambda s, d, c=_cols: _decoded(s, d).select("o_orderkey", *c), f"SELECT o_orderkey, {', '.join(_cols)} FROM ({_DECODED_SQL})")
_add("rank_histogram", lambda s, d: _decoded(s, d).groupBy("priority_rank").agg(F.count("*").alias("n")), f"SELECT priority_rank, count(*) AS n FROM ({_DECODED_SQL}) GROUP BY 1")
_add(
    "failure_fraction",
    lambda s, d: _decoded(s, d).agg(*[F.round(F.avg((F.col(c) != 0).cast("double")), 9).alias(c) for c in ("status_rank", "priority_rank", "large_xor", "customer_diff", "customer_diff_tol")]),
    "SELECT " + ", ".join(f"round(avg(CASE WHEN {c} <> 0 THEN 1.0::DOUBLE ELSE 0 END), 9) AS {c}" for c in ("status_rank", "priority_rank", "large_xor", "customer_diff", "customer_diff_tol")) + f" FROM ({_DECODED_SQL})",
)

# Codes and columnar codecs.

_add("code_digits", lambda s, d: codes.decimal_digits(table(s, d, "orders").select((F.pmod("o_orderkey", F.lit(8)) / 8.0).alias("c")), "c"), "SELECT 3::BIGINT AS digits")
_add("code_to_int", lambda s, d: table(s, d, "orders").select("o_orderkey", codes.to_int(F.pmod("o_orderkey", F.lit(8)) / 8.0, 3).alias("code")), "SELECT o_orderkey, CAST(round(o_orderkey % 8 / 8.0 * 1000) AS BIGINT) AS code FROM orders")

_RUNS = "WITH m AS (SELECT {o} AS pos, {v} AS value, {p} AS part, CASE WHEN lag({v}) OVER (PARTITION BY {p} ORDER BY {o}) = {v} THEN 0 ELSE 1 END AS fresh FROM {t}), g AS (SELECT *, sum(fresh) OVER (PARTITION BY part ORDER BY pos) AS run FROM m) SELECT CAST(run AS BIGINT) AS run, value, min(pos) AS start, count(*) AS length FROM g GROUP BY part, run, value"
_add("rle_runs_orderstatus", lambda s, d: columnar.runs(table(s, d, "orders"), "o_orderkey", "o_orderstatus"), _RUNS.format(o="o_orderkey", v="o_orderstatus", p="0", t="orders"))
_add(
    "run_statistics",
    lambda s, d: columnar.run_stats(table(s, d, "orders"), "o_orderkey", "o_orderstatus"),
    f"SELECT count(*) AS runs, CAST(sum(length) AS BIGINT) AS n, round(avg(length), 6) AS mean_length, max(length) AS longest FROM ({_RUNS.format(o='o_orderkey', v='o_orderstatus', p='0', t='orders')})",
)
_add("delta_custkey", lambda s, d: columnar.delta(table(s, d, "orders").select("o_orderkey", "o_custkey"), "o_orderkey", "o_custkey").select("o_orderkey", "delta"), "SELECT o_orderkey, o_custkey - coalesce(lag(o_custkey) OVER (ORDER BY o_orderkey), 0) AS delta FROM orders")


def _experts(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "orders").select("o_orderkey", F.pmod(F.floor(F.col("o_orderkey") / 7) + F.pmod("o_custkey", F.lit(2)), F.lit(3)).cast("long").alias("expert"))


_EXPERTS = "(SELECT o_orderkey, CAST((o_orderkey // 7 + o_custkey % 2) % 3 AS BIGINT) AS expert FROM orders)"
_add("expert_label_runs", lambda s, d: columnar.runs(_experts(s, d), "o_orderkey", "expert"), _RUNS.format(o="o_orderkey", v="expert", p="0", t=_EXPERTS))
_add("expert_grouped_index", lambda s, d: columnar.delta(_experts(s, d), "o_orderkey", "o_orderkey", "expert").select("o_orderkey", "expert", "delta"), f"SELECT o_orderkey, expert, o_orderkey - coalesce(lag(o_orderkey) OVER (PARTITION BY expert ORDER BY o_orderkey), 0) AS delta FROM {_EXPERTS}")
_add(
    "expert_mapping_choice",
    lambda s, d: columnar.runs(_experts(s, d), "o_orderkey", "expert").agg(F.count("*").alias("label_runs"), F.sum("length").alias("n")).crossJoin(columnar.delta(_experts(s, d), "o_orderkey", "o_orderkey", "expert").agg(F.max("delta").alias("largest_delta"))),
    f"WITH r AS ({_RUNS.format(o='o_orderkey', v='expert', p='0', t=_EXPERTS)}), i AS (SELECT o_orderkey - coalesce(lag(o_orderkey) OVER (PARTITION BY expert ORDER BY o_orderkey), 0) AS delta FROM {_EXPERTS}) SELECT (SELECT count(*) FROM r) AS label_runs, (SELECT CAST(sum(length) AS BIGINT) FROM r) AS n, (SELECT max(delta) FROM i) AS largest_delta",
)
_BIN = "length(bin({}))"
_add(
    "expert_mapping_bits",
    lambda s, d: experts.mapping_bits(_experts(s, d), row_id="o_orderkey"),
    f"WITH r AS ({_RUNS.format(o='o_orderkey', v='expert', p='0', t=_EXPERTS)}), i AS (SELECT o_orderkey - coalesce(lag(o_orderkey) OVER (PARTITION BY expert ORDER BY o_orderkey), 0) AS delta FROM {_EXPERTS}) "
    f"SELECT (SELECT CAST(sum({_BIN.format('length')} + {_BIN.format('greatest(value, 1)')}) AS BIGINT) FROM r) AS label_bits, (SELECT CAST(count(*) * {_BIN.format('max(delta)')} AS BIGINT) FROM i) AS index_bits",
)
_add("bitpack_width_custkey", lambda s, d: columnar.bitpack_width(table(s, d, "orders"), "o_custkey"), "SELECT min(o_custkey) AS lo, max(o_custkey) AS hi, CAST(length(bin(max(o_custkey) - min(o_custkey))) AS BIGINT) AS bits FROM orders")
_ENT = ["o_orderstatus", "o_orderpriority"]
_add(
    "entropy_bits",
    lambda s, d: columnar.entropy_bits(table(s, d, "orders"), _ENT),
    "SELECT col, CAST(sum(n) AS BIGINT) AS n, count(*) AS values, round(-sum(n / t * log2(n / t)), 6) AS bits FROM (SELECT *, sum(n) OVER (PARTITION BY col)::DOUBLE AS t FROM (" + " UNION ALL ".join(f"SELECT '{c}' AS col, {c} AS v, count(*)::DOUBLE AS n FROM orders GROUP BY 2" for c in _ENT) + ")) GROUP BY col",
)
_add("huffman_code_lengths", lambda s, d: columnar.huffman_cost(_decoded(s, d), "priority_rank"))
_add("codec_sizes_orders", lambda s, d: lossless.codec_sizes(table(s, d, "orders").select("o_orderkey", F.col("o_custkey"), _status_code().alias("status")), ["o_custkey", "status"], "o_orderkey"))


def _status_code():
    return F.expr("CASE o_orderstatus WHEN 'F' THEN 0L WHEN 'O' THEN 1L ELSE 2L END")


def _raw_bytes(s: SparkSession, d: str) -> DataFrame:
    from tuplepack import metrics

    out = None
    for t in ("nation", "region", "conversations", "labels"):
        row = metrics.raw_csv_bytes(table(s, d, t)).select(F.lit(t).alias("tab"), "*")
        out = row if out is None else out.unionAll(row)
    return out


_COLS = {"nation": ["n_nationkey", "n_name", "n_regionkey"], "region": ["r_regionkey", "r_name"], "conversations": ["conv_id", "turn", "role", "text"], "labels": ["doc_id", "quality", "toxic"]}
_add("raw_csv_bytes", _raw_bytes, " UNION ALL ".join(f"SELECT '{t}' AS tab, count(*) AS n_rows, CAST(sum({' + '.join(f'strlen(CAST({c} AS VARCHAR)) + 1' for c in cs)}) AS BIGINT) AS bytes FROM {t}" for t, cs in _COLS.items()))

# Dependencies.

_FD = ["c_nationkey", "n_name", "n_regionkey", "r_name", "c_mktsegment"]
_FD_SRC = "(SELECT c_nationkey, n_name, n_regionkey, r_name, c_mktsegment FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey)"
_add(
    "fd_pairs",
    lambda s, d: fd.find(dependent_keys(s, d), _FD),
    " UNION ALL ".join(f"SELECT '{a}' AS determinant, '{b}' AS dependent FROM {_FD_SRC} HAVING count(DISTINCT ({a}, {b})) = count(DISTINCT {a})" for a in _FD for b in _FD if a != b),
)


def _fd_roundtrip(s: SparkSession, d: str) -> DataFrame:
    df = dependent_keys(s, d)
    kept, maps = fd.drop_determined(df, [("c_nationkey", "n_name"), ("c_nationkey", "n_regionkey"), ("c_nationkey", "r_name")])
    return fd.restore(kept, maps, _FD)


_add("fd_drop_roundtrip", _fd_roundtrip, f"SELECT * FROM {_FD_SRC}")
_NUM = ["l_quantity", "l_extendedprice", "l_discount", "l_tax"]
_add(
    "corr_pairs",
    lambda s, d: fd.corr_matrix(table(s, d, "lineitem"), _NUM).select("a", "b", F.round("corr", 6).alias("corr")),
    " UNION ALL ".join(f"SELECT '{a}' AS a, '{b}' AS b, round(corr({a}, {b}), 6) AS corr FROM lineitem" for i, a in enumerate(_NUM) for b in _NUM[i + 1 :]),
)


def _network_bits(s: SparkSession, d: str) -> DataFrame:
    df = table(s, d, "orders").select(_status_code().alias("x_0"), (F.substring("o_orderpriority", 1, 1).cast("long") - 1).alias("x_1"), F.pmod("o_custkey", F.lit(10)).cast("long").alias("x_2"))
    plan = TablePlan([ColumnPlan("status", "category", "string", values=_STATUS), ColumnPlan("priority", "category", "string", values=_PRIORITY), ColumnPlan("digit", "number", "bigint", hi=9)])
    net_ = bayesnet.Network([0, 1, 2], {0: [], 1: [0], 2: [0, 1]}, [1, 1, 1])
    return bayesnet.coded_bits(df, plan, net_).select("col", F.round("bits", 3).alias("bits"), "cells")


def _bits_sql(name: str, v: str, keys: str) -> str:
    group = f"GROUP BY {keys}" if keys else ""
    part = f"{keys}, " if keys else ""
    return f"SELECT '{name}' AS col, round(sum(t * log2(t) - s), 3) AS bits, CAST(sum(c) AS BIGINT) AS cells FROM (SELECT sum(n)::DOUBLE AS t, sum(n * log2(n)) AS s, count(*) AS c FROM (SELECT {part}{v} AS v, count(*)::DOUBLE AS n FROM o GROUP BY {part}{v}) {group})"


_add(
    "network_code_length",
    _network_bits,
    "WITH o AS (SELECT o_orderstatus AS a, o_orderpriority AS b, o_custkey % 10 AS c FROM orders) " + " UNION ALL ".join((_bits_sql("status", "a", ""), _bits_sql("priority", "b", "a"), _bits_sql("digit", "c", "a, b"))),
)

# Samples and predicates.

_H = "(o_orderkey + 17) * 2654435761 % 4294967296"
_add("sample_hash_filter", lambda s, d: table(s, d, "orders").where(sampling.multiplicative_hash("o_orderkey", seed=17) < (1 << 32) // 10).select("o_orderkey"), f"SELECT o_orderkey FROM orders WHERE {_H} < 429496729")
_add(
    "sample_stratified",
    lambda s, d: sampling.stratified(table(s, d, "orders"), "o_orderpriority", 50, "o_orderkey", 17).select("o_orderkey", "o_orderpriority"),
    f"SELECT o_orderkey, o_orderpriority FROM (SELECT *, row_number() OVER (PARTITION BY o_orderpriority ORDER BY {_H}, o_orderkey) AS r FROM orders) WHERE r <= 50",
)
_add(
    "predicate_like_codes",
    lambda s, d: dictionary.encode(table(s, d, "orders"), "o_orderpriority", _PRIORITY, "c").where(predicates.like("c", _PRIORITY, "%I%H%") | predicates.like("c", _PRIORITY, "5%")).select("o_orderkey"),
    "SELECT o_orderkey FROM orders WHERE o_orderpriority LIKE '%I%H%' OR o_orderpriority LIKE '5%'",
)


def _between(s: SparkSession, d: str) -> DataFrame:
    df = table(s, d, "orders")
    lo, hi = numeric.fit_range(df, ["o_totalprice"])["o_totalprice"]
    may, sure = predicates.between_on_buckets("b", lo, hi, 0.01, 100_000, 200_000)
    b = df.withColumn("b", numeric.quantize("o_totalprice", lo, hi, 0.01))
    return b.where(may & (sure | F.col("o_totalprice").between(100_000, 200_000))).select("o_orderkey")


_add("predicate_between_buckets", _between, "SELECT o_orderkey FROM orders WHERE o_totalprice BETWEEN 100000 AND 200000")
