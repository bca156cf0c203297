"""Queries of the experiments' relations and of the relational operators around archives."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tuplepack import workloads
from tuplepack.functions import numeric, rowid
from tuplepack.workloads import table

QUERIES: dict = {}
SQL: dict[str, str] = {}


def _add(name: str, query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql:
        SQL[name] = sql


_STAR = (
    "lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey "
    "JOIN nation cn ON c_nationkey = cn.n_nationkey JOIN region cr ON cn.n_regionkey = cr.r_regionkey JOIN nation sn ON s_nationkey = sn.n_nationkey JOIN region sr ON sn.n_regionkey = sr.r_regionkey"
)
_DAY = "CAST(date_diff('day', DATE '1970-01-01', CAST({} AS DATE)) AS INTEGER)"
_EXPR = {
    "c_nation": "cn.n_name",
    "c_region": "cr.r_name",
    "s_nation": "sn.n_name",
    "s_region": "sr.r_name",
    "order_year": "CAST(year(o_orderdate) AS INTEGER)",
    "order_month": "CAST(month(o_orderdate) AS INTEGER)",
    "ship_year": "CAST(year(l_shipdate) AS INTEGER)",
    "ship_month": "CAST(month(l_shipdate) AS INTEGER)",
    "ship_day": _DAY.format("l_shipdate"),
    "order_day": _DAY.format("o_orderdate"),
    "price_per_unit": "floor(l_extendedprice * 100 / l_quantity) / 100.0::DOUBLE",
    "net_price": "round(l_extendedprice * (1 - l_discount), 4)",
    "lag_days": f"{_DAY.format('l_shipdate')} - {_DAY.format('o_orderdate')}",
}


def _select(cols: list[str]) -> str:
    return ", ".join(f"{_EXPR[c]} AS {c}" if c in _EXPR else c for c in cols)


_add("wide_star_categorical", workloads.categorical_star, f"SELECT {_select(workloads.CATEGORICAL)} FROM {_STAR}")
_add("wide_star_numeric", workloads.numeric_star, f"SELECT {_select(workloads.NUMERIC)} FROM {_STAR}")
_add("wide_star_full", workloads.full_star, f"SELECT {_select(['l_orderkey', 'c_name', *dict.fromkeys(workloads.CATEGORICAL + workloads.NUMERIC)])} FROM {_STAR}")
_add("wide_vectors", workloads.wide_vectors, "SELECT vec_id, " + ", ".join(f"embedding[{i + 1}] AS e{i}" for i in range(32)) + " FROM embeddings")


def _count_sql(pattern: str) -> str:
    return f"CAST(length(text) - length(regexp_replace(text, '{pattern}', '', 'g')) AS BIGINT)"


_add(
    "text_statistics",
    workloads.text_statistics,
    f"SELECT doc_id, n_chars, {_count_sql(' ')} AS n_spaces, {_count_sql('[aeiou]')} AS n_vowels, {_count_sql('[0-9]')} AS n_digits, {_count_sql('[A-Z]')} AS n_upper, {_count_sql(chr(92) + 'n')} AS n_lines, CAST(len(string_split(text, ' ')) AS BIGINT) AS n_words FROM documents",
)
_BRANDS = sorted(f"Brand#{i}" for i in range(1, 26))
_TYPES = ["ECONOMY", "LARGE", "MEDIUM", "PROMO", "SMALL", "STANDARD"]
_add(
    "sparse_flags",
    workloads.sparse_flags,
    "SELECT p_partkey, " + ", ".join(f"CAST(p_brand = '{b}' AS INTEGER) AS brand_{i + 1}" for i, b in enumerate(_BRANDS)) + ", " + ", ".join(f"CAST(p_type = '{t}' AS INTEGER) AS type_{t}" for t in _TYPES) + ", p_size, p_retailprice FROM part",
)
_add("parallel_lines", workloads.parallel_lines, "SELECT p_partkey, 900 + (p_partkey % 1000) / 10.0::DOUBLE AS p_retailprice FROM part")
_add("dependent_keys", workloads.dependent_keys, "SELECT c_nationkey, n_name, n_regionkey, r_name, c_mktsegment FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey")
_add("binary_labels", workloads.binary_labels, "SELECT * FROM labels")
_add("row_ids_dense", lambda s, d: rowid.attach_dense(table(s, d, "orders")).select("o_orderkey", "row_id"), "SELECT o_orderkey, o_orderkey AS row_id FROM orders")

# Joins.


def _range_join(s: SparkSession, d: str) -> DataFrame:
    df = table(s, d, "orders")
    lo, hi = numeric.fit_range(df, ["o_totalprice"])["o_totalprice"]
    edges = [(b, lo + b * (hi - lo) / 10, float("inf") if b == 9 else lo + (b + 1) * (hi - lo) / 10) for b in range(10)]
    table_ = s.createDataFrame(edges, "bucket long, low double, high double")
    return df.join(F.broadcast(table_), (F.col("o_totalprice") >= F.col("low")) & (F.col("o_totalprice") < F.col("high"))).groupBy("bucket").agg(F.count("*").alias("n"))


_add("range_join_buckets", _range_join, "WITH r AS (SELECT min(o_totalprice) AS lo, max(o_totalprice) AS hi FROM orders) SELECT CAST(least(floor((o_totalprice - lo) / ((hi - lo) / 10)), 9) AS BIGINT) AS bucket, count(*) AS n FROM orders, r GROUP BY 1")


def _as_of(s: SparkSession, d: str) -> DataFrame:
    """The last error of the same user at or before each purchase: a union sorted by time, carried forward."""
    ev = table(s, d, "events")
    w = Window.partitionBy("user_id").orderBy("ts").rowsBetween(Window.unboundedPreceding, 0)
    last = F.last(F.when(F.col("event_type") == "error", F.col("event_id")), ignorenulls=True).over(w)
    return ev.withColumn("last_error", last).where("event_type = 'purchase'").select("event_id", "last_error")


_add("as_of_last_error", _as_of, "SELECT p.event_id, e.event_id AS last_error FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'error') e ON p.user_id = e.user_id AND p.ts >= e.ts")


def _interval(s: SparkSession, d: str) -> DataFrame:
    """Events within half a day before a refund-like error of the same user: an equi-join on day buckets, then the exact test."""
    ev = table(s, d, "events")
    err = ev.where("event_type = 'error'").select("user_id", F.col("ts").alias("t1"), F.explode(F.array(F.to_date("ts"), F.date_sub(F.to_date("ts"), 1))).alias("day"))
    return ev.withColumn("day", F.to_date("ts")).join(err, ["user_id", "day"]).where("ts <= t1 and ts > t1 - interval 12 hours").groupBy("event_type").agg(F.count("*").alias("n"))


_add("interval_join_errors", _interval, "SELECT v.event_type, count(*) AS n FROM events v JOIN events e ON v.user_id = e.user_id AND e.event_type = 'error' AND v.ts <= e.ts AND v.ts > e.ts - INTERVAL 12 HOUR GROUP BY 1")
_add("semi_join_seen", lambda s, d: table(s, d, "customer").join(table(s, d, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey"), "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders)")
_add("anti_join_unseen", lambda s, d: table(s, d, "documents").join(table(s, d, "labels"), "doc_id", "left_anti").select("doc_id"), "SELECT doc_id FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")
_add(
    "nearest_centroid",
    lambda s, d: table(s, d, "part").join(F.broadcast(s.createDataFrame([(0, 910.0), (1, 950.0), (2, 990.0)], "k long, c double")), F.lit(True)).groupBy("p_partkey").agg(F.min_by("k", F.struct(F.abs(F.col("p_retailprice") - F.col("c")), "k")).alias("k")),
    "SELECT p_partkey, CAST(CASE WHEN abs(p_retailprice - 910) <= abs(p_retailprice - 950) AND abs(p_retailprice - 910) <= abs(p_retailprice - 990) THEN 0 WHEN abs(p_retailprice - 950) <= abs(p_retailprice - 990) THEN 1 ELSE 2 END AS BIGINT) AS k FROM part",
)
_add("full_outer_diff", lambda s, d: table(s, d, "orders").where("o_orderkey % 3 <> 0").select(F.col("o_orderkey").alias("a")).join(table(s, d, "orders").where("o_orderkey % 2 = 0").select(F.col("o_orderkey").alias("b")), F.col("a") == F.col("b"), "full_outer").agg(F.sum(F.col("b").isNull().cast("long")).alias("only_a"), F.sum(F.col("a").isNull().cast("long")).alias("only_b")), "SELECT CAST(sum(CASE WHEN o_orderkey % 2 <> 0 AND o_orderkey % 3 <> 0 THEN 1 ELSE 0 END) AS BIGINT) AS only_a, CAST(sum(CASE WHEN o_orderkey % 2 = 0 AND o_orderkey % 3 = 0 THEN 1 ELSE 0 END) AS BIGINT) AS only_b FROM orders")

# Aggregates and windows.

_add("rollup_prices", lambda s, d: table(s, d, "orders").rollup("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"), F.grouping_id().cast("long").alias("g")), "SELECT o_orderstatus, o_orderpriority, count(*) AS n, CAST(grouping_id(o_orderstatus, o_orderpriority) AS BIGINT) AS g FROM orders GROUP BY ROLLUP (o_orderstatus, o_orderpriority)")
_add("cube_segments", lambda s, d: table(s, d, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.max("l_quantity").alias("most")), "SELECT l_returnflag, l_linestatus, count(*) AS n, max(l_quantity) AS most FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
_add(
    "grouping_sets_pairs",
    lambda s, d: table(s, d, "part").groupingSets([["p_brand"], ["p_type"], ["p_brand", "p_type"]], "p_brand", "p_type").agg(F.count("*").alias("n")),
    "SELECT p_brand, p_type, count(*) AS n FROM part GROUP BY GROUPING SETS ((p_brand), (p_type), (p_brand, p_type))",
)
_add("pivot_status", lambda s, d: table(s, d, "orders").groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).agg(F.count("o_orderkey")), "SELECT o_orderpriority, count(*) FILTER (o_orderstatus = 'F') AS F, count(*) FILTER (o_orderstatus = 'O') AS O, count(*) FILTER (o_orderstatus = 'P') AS P FROM orders GROUP BY 1")
_add("unpivot_numbers", lambda s, d: table(s, d, "lineitem").select("l_tax", "l_discount").unpivot([], ["l_tax", "l_discount"], "col", "value").groupBy("col", "value").agg(F.count("*").alias("n")), "SELECT col, value, count(*) AS n FROM (SELECT 'l_tax' AS col, l_tax AS value FROM lineitem UNION ALL SELECT 'l_discount', l_discount FROM lineitem) GROUP BY 1, 2")
_add("quantiles_price", lambda s, d: table(s, d, "orders").agg(*[F.round(F.percentile("o_totalprice", q), 4).alias(f"p{int(q * 100)}") for q in (0.25, 0.5, 0.9)]), "SELECT " + ", ".join(f"round(quantile_cont(o_totalprice, {q}), 4) AS p{int(q * 100)}" for q in (0.25, 0.5, 0.9)) + " FROM orders")
_add("majority_values", lambda s, d: table(s, d, "orders").groupBy("o_orderpriority", "o_orderstatus").agg(F.count("*").alias("n")).groupBy("o_orderpriority").agg(F.max_by("o_orderstatus", F.struct("n", "o_orderstatus")).alias("status")), "SELECT o_orderpriority, arg_max(o_orderstatus, (n, o_orderstatus)) AS status FROM (SELECT o_orderpriority, o_orderstatus, count(*) AS n FROM orders GROUP BY 1, 2) GROUP BY 1")
_add("top_customers", lambda s, d: table(s, d, "orders").groupBy("o_custkey").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "o_custkey").limit(20), "SELECT o_custkey, count(*) AS n FROM orders GROUP BY 1 ORDER BY n DESC, o_custkey LIMIT 20")


def _ranks(s: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("p_brand").orderBy("p_size", "p_partkey")
    wr = Window.partitionBy("p_brand").orderBy("p_size")
    return table(s, d, "part").select("p_partkey", F.row_number().over(w).cast("long").alias("row"), F.rank().over(wr).cast("long").alias("rank"), F.dense_rank().over(wr).cast("long").alias("dense"), F.ntile(4).over(w).cast("long").alias("tile"), F.lag("p_size").over(w).cast("long").alias("before"), F.lead("p_size").over(w).cast("long").alias("after"))


_add("window_ranks", _ranks, "SELECT p_partkey, row_number() OVER w AS row, rank() OVER r AS rank, dense_rank() OVER r AS dense, CAST(ntile(4) OVER w AS BIGINT) AS tile, CAST(lag(p_size) OVER w AS BIGINT) AS before, CAST(lead(p_size) OVER w AS BIGINT) AS after FROM part WINDOW w AS (PARTITION BY p_brand ORDER BY p_size, p_partkey), r AS (PARTITION BY p_brand ORDER BY p_size)")
_add(
    "window_running_coverage",
    lambda s, d: table(s, d, "documents").groupBy("source").agg(F.count("*").alias("n")).withColumn("upto", F.sum("n").over(Window.orderBy(F.desc("n"), "source").rowsBetween(Window.unboundedPreceding, 0))),
    "SELECT source, count(*) AS n, CAST(sum(count(*)) OVER (ORDER BY count(*) DESC, source ROWS UNBOUNDED PRECEDING) AS BIGINT) AS upto FROM documents GROUP BY source",
)
_add("correlated_rank", lambda s, d: _sql(s, d, ["nation"], "SELECT n_nationkey, (SELECT count(*) FROM nation m WHERE m.n_regionkey = n.n_regionkey AND m.n_nationkey < n.n_nationkey) AS rank FROM nation n"), "SELECT n_nationkey, (SELECT count(*) FROM nation m WHERE m.n_regionkey = n.n_regionkey AND m.n_nationkey < n.n_nationkey) AS rank FROM nation n")
_add("set_operations", lambda s, d: table(s, d, "orders").select("o_custkey").exceptAll(table(s, d, "customer").select(F.col("c_custkey"))).groupBy("o_custkey").agg(F.count("*").alias("n")), "SELECT o_custkey, count(*) - 1 AS n FROM orders GROUP BY 1 HAVING count(*) > 1")
_add("json_property", lambda s, d: table(s, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k")), "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
_add("url_hosts", lambda s, d: table(s, d, "pages").select(F.parse_url("url", F.lit("HOST")).alias("host")).groupBy("host").agg(F.count("*").alias("n")), "SELECT regexp_extract(url, '^https?://([^/?#]+)', 1) AS host, count(*) AS n FROM pages GROUP BY 1")
_add("sql_functions", lambda s, d: _sql_functions(s, d), "WITH r AS (SELECT min(o_totalprice) AS lo, max(o_totalprice) AS hi FROM orders) SELECT o_orderkey, CAST(least(floor((o_totalprice - lo) / ((hi - lo) / 10)), 9) AS BIGINT) AS b FROM orders, r")


def _sql(s: SparkSession, d: str, names: list[str], query: str) -> DataFrame:
    for n in names:
        table(s, d, n).createOrReplaceTempView(n)
    return s.sql(query)


def _sql_functions(s: SparkSession, d: str) -> DataFrame:
    """Buckets as a function for SQL users."""
    s.sql("CREATE OR REPLACE TEMPORARY FUNCTION tuplepack_bucket(v DOUBLE, lo DOUBLE, hi DOUBLE, n INT) RETURNS BIGINT RETURN CAST(LEAST(FLOOR((v - lo) / ((hi - lo) / n)), n - 1) AS BIGINT)")
    return _sql(s, d, ["orders"], "WITH r AS (SELECT min(o_totalprice) AS lo, max(o_totalprice) AS hi FROM orders) SELECT o_orderkey, tuplepack_bucket(o_totalprice, lo, hi, 10) AS b FROM orders CROSS JOIN r")


# Windows of time, on tables; the streams use the same functions.


def _windows(s: SparkSession, d: str) -> DataFrame:
    from tuplepack.streaming.archive import window_counts

    return window_counts(table(s, d, "events")).select("start", "event_type", "n", F.round("total", 4).alias("total"))


_add("window_counts", _windows, "SELECT time_bucket(INTERVAL 1 DAY, ts) AS start, event_type, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY 1, 2")


def _sessions(s: SparkSession, d: str) -> DataFrame:
    from tuplepack.streaming.archive import sessions

    return sessions(table(s, d, "events"), "3 hours").groupBy("user_id").agg(F.count("*").alias("sessions"), F.max("n").alias("longest"))


_add(
    "session_windows",
    _sessions,
    "WITH m AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w < INTERVAL 3 HOUR THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), g AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM m) SELECT user_id, count(*) AS sessions, max(n) AS longest FROM (SELECT user_id, k, count(*) AS n FROM g GROUP BY 1, 2) GROUP BY 1",
)
