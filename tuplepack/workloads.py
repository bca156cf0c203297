"""Relations that stand in for the experiments' data sets, built from the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def wide_vectors(spark: SparkSession, sf_dir: str, dims: int = 32) -> DataFrame:
    """Small and all numeric: the first ``dims`` components of the vectors."""
    return table(spark, sf_dir, "embeddings").select("vec_id", *[F.element_at("embedding", i + 1).alias(f"e{i}") for i in range(dims)])


def text_statistics(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Numeric and strongly dependent: counts of kinds of characters in the documents."""

    def count(pattern):
        return (F.length("text") - F.length(F.regexp_replace("text", pattern, ""))).cast("long")

    return table(spark, sf_dir, "documents").select(
        "doc_id",
        "n_chars",
        count(" ").alias("n_spaces"),
        count("[aeiou]").alias("n_vowels"),
        count("[0-9]").alias("n_digits"),
        count("[A-Z]").alias("n_upper"),
        count("\n").alias("n_lines"),
        F.size(F.split("text", " ")).cast("long").alias("n_words"),
    )


def sparse_flags(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Mostly flags: one column for each brand and type of the parts, with size and price."""
    part = table(spark, sf_dir, "part")
    values = part.agg(F.sort_array(F.collect_set("p_brand")).alias("b"), F.sort_array(F.collect_set("p_type")).alias("t"))
    row = values.first()  # two dictionaries of 25 and 6 values
    flags = [(F.col("p_brand") == b).cast("int").alias(f"brand_{i + 1}") for i, b in enumerate(row.b)]
    flags += [(F.col("p_type") == t).cast("int").alias(f"type_{t}") for t in row.t]
    return part.select("p_partkey", *flags, "p_size", "p_retailprice")


def _star(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The fact table joined with its dimensions; the dimensions' joins are on unique keys, so rows stay."""
    t = {n: table(spark, sf_dir, n) for n in ("lineitem", "orders", "customer", "nation", "region", "part", "supplier")}
    geo = t["nation"].join(F.broadcast(t["region"]), F.col("n_regionkey") == F.col("r_regionkey"))
    cust = t["customer"].join(F.broadcast(geo.select(F.col("n_nationkey").alias("c_key"), F.col("n_name").alias("c_nation"), F.col("r_name").alias("c_region"))), F.col("c_nationkey") == F.col("c_key")).drop("c_key")
    supp = t["supplier"].join(F.broadcast(geo.select(F.col("n_nationkey").alias("s_key"), F.col("n_name").alias("s_nation"), F.col("r_name").alias("s_region"))), F.col("s_nationkey") == F.col("s_key")).drop("s_key")
    out = t["lineitem"].join(t["orders"], F.col("l_orderkey") == F.col("o_orderkey"))
    out = out.join(cust, F.col("o_custkey") == F.col("c_custkey")).join(t["part"], F.col("l_partkey") == F.col("p_partkey")).join(supp, F.col("l_suppkey") == F.col("s_suppkey"))
    return out


CATEGORICAL = ["l_linenumber", "l_quantity", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "o_orderstatus", "o_orderpriority", "c_mktsegment", "c_nation", "c_region", "s_nation", "s_region", "p_name", "p_brand", "p_type", "p_size", "order_year", "order_month", "ship_year", "ship_month"]
NUMERIC = ["l_quantity", "l_extendedprice", "l_discount", "l_tax", "ship_day", "order_day", "o_totalprice", "c_acctbal", "s_acctbal", "p_retailprice", "p_size", "l_partkey", "l_suppkey", "o_custkey", "price_per_unit", "net_price", "lag_days"]


def _derived(star: DataFrame) -> DataFrame:
    day = lambda c: F.unix_date(F.col(c).cast("date"))
    return star.withColumns(
        {
            "order_year": F.year("o_orderdate"),
            "order_month": F.month("o_orderdate"),
            "ship_year": F.year("l_shipdate"),
            "ship_month": F.month("l_shipdate"),
            "ship_day": day("l_shipdate"),
            "order_day": day("o_orderdate"),
            "price_per_unit": F.floor(F.col("l_extendedprice") * 100 / F.col("l_quantity")) / F.lit(100.0),
            "net_price": F.round(F.col("l_extendedprice") * (1 - F.col("l_discount")), 4),
            "lag_days": day("l_shipdate") - day("o_orderdate"),
        }
    )


def categorical_star(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All categorical; numbers among them count as categories."""
    return _derived(_star(spark, sf_dir)).select(*CATEGORICAL)


CATEGORICAL_KINDS = {c: "category" for c in ("l_linenumber", "l_quantity", "l_discount", "l_tax", "p_size", "order_year", "order_month", "ship_year", "ship_month")}


def numeric_star(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All numeric, three columns computed from others."""
    return _derived(_star(spark, sf_dir)).select(*NUMERIC)


def full_star(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Both, with keys and names: the widest."""
    both = list(dict.fromkeys(CATEGORICAL + NUMERIC))
    return _derived(_star(spark, sf_dir)).select("l_orderkey", "c_name", *both)


def parallel_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two columns on parallel line segments: simple for two experts, hard for clusters."""
    return table(spark, sf_dir, "part").select("p_partkey", "p_retailprice")


def dependent_keys(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Functional dependencies: customer key to nation to region."""
    n = table(spark, sf_dir, "nation").join(F.broadcast(table(spark, sf_dir, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    return table(spark, sf_dir, "customer").join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey")).select("c_nationkey", "n_name", "n_regionkey", "r_name", "c_mktsegment")


def binary_labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "labels")


WORKLOADS = {
    "wide": lambda s, d: wide_vectors(s, d).drop("vec_id"),
    "flags": sparse_flags,
    "categorical": categorical_star,
    "numeric": numeric_star,
    "star": full_star,
    "lines": parallel_lines,
    "text": lambda s, d: text_statistics(s, d).drop("doc_id"),
}
KINDS = {"categorical": CATEGORICAL_KINDS}
