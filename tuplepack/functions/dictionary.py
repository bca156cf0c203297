"""Dictionary codes of low-cardinality columns."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: Up to so many values a dictionary is an inlined map, above it a broadcast join.
INLINE_VALUES = 64


def frequencies(df: DataFrame, cols: list[str]) -> DataFrame:
    """(col, value, n): counts of the values, as strings, of all columns in one pass with partial aggregation."""
    pairs = F.explode(F.array(*[F.struct(F.lit(c).alias("col"), F.col(f"`{c}`").cast("string").alias("value")) for c in cols]))
    return df.select(pairs.alias("p")).groupBy("p.col", "p.value").agg(F.count("*").alias("n"))


def fit(df: DataFrame, cols: list[str], order: str = "value", coverage: float = 1.0, head_max: int | None = None) -> DataFrame:
    """(col, value, n, code): codes 0, 1, ... by value or by falling frequency; null is a value, coded last among equals.

    With ``coverage`` below 1 (or ``head_max``) only the most frequent values that reach it are coded:
    the head of a skewed column; the rest are escapes.
    """
    freq = frequencies(df, cols)
    if coverage < 1 or head_max:
        by_count = Window.partitionBy("col").orderBy(F.desc("n"), F.asc_nulls_last("value"))
        before = F.coalesce(F.sum("n").over(by_count.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
        total = F.sum("n").over(Window.partitionBy("col"))
        freq = freq.withColumn("__before", before).withColumn("__rank", F.row_number().over(by_count)).withColumn("__total", total)
        freq = freq.where(F.col("__before") < F.lit(coverage) * F.col("__total"))
        freq = (freq.where(F.col("__rank") <= head_max) if head_max else freq).drop("__before", "__rank", "__total")
    keys = [F.asc_nulls_last("value")] if order == "value" else [F.desc("n"), F.asc_nulls_last("value")]
    return freq.withColumn("code", (F.row_number().over(Window.partitionBy("col").orderBy(*keys)) - 1).cast("long"))


def heads(df: DataFrame, cols: list[str], coverage: float = 1.0, head_max: int = 1024) -> dict[str, list[tuple]]:
    """The most frequent values of each column with their counts, most frequent first (ties by value, null last), as few
    as reach ``coverage`` of the rows and ``head_max`` at most.

    A sketch proposes the values and a second pass counts them, so columns of many values are neither
    shuffled nor sorted; a value too rare for the sketch isn't part of a head.
    """
    if not cols:
        return {}
    text = {c: F.col(f"`{c}`").cast("string") for c in cols}
    sketches = [F.expr(f"approx_top_k(cast(`{c}` as string), {head_max}, {max(10_000, 10 * head_max)})").alias(f"t{i}") for i, c in enumerate(cols)]
    row = df.agg(F.count("*").alias("n"), *sketches, *[F.count_if(text[c].isNull()).alias(f"z{i}") for i, c in enumerate(cols)]).first()
    likely = {c: [x["item"] for x in row[f"t{i}"] or [] if x["item"] is not None] for i, c in enumerate(cols)}
    pairs = [F.when(text[c].isin(v), F.struct(F.lit(c).alias("col"), text[c].alias("value"))) for c, v in likely.items() if v]
    counted = df.select(F.explode(F.array_compact(F.array(*pairs))).alias("p")).groupBy("p.col", "p.value").agg(F.count("*").alias("n")).collect() if pairs else []
    out = {}
    for i, c in enumerate(cols):
        found = [(r.value, r.n) for r in counted if r.col == c] + ([(None, row[f"z{i}"])] if row[f"z{i}"] else [])
        found.sort(key=lambda x: (-x[1], x[0] is None, x[0] or ""))
        before, out[c] = 0, []
        for v, n in found[:head_max]:
            if before >= coverage * row.n:
                break
            out[c].append((v, n))
            before += n
    return out


def collect(codes: DataFrame, most: int) -> dict[str, list]:
    """Values of each column in code order; refuses dictionaries of more than ``most`` values a column."""
    out: dict[str, list] = {}
    for r in codes.where(F.col("code") <= most).orderBy("col", "code").collect():
        out.setdefault(r.col, []).append(r.value)
        if len(out[r.col]) > most:
            raise ValueError(f"column {r.col} has over {most} values")
    return out


def code_of(col: str, values: list) -> Column | None:
    """The code of a value as an expression, null outside the dictionary; None if the dictionary is too large to be inlined."""
    if len(values) > INLINE_VALUES:
        return None
    text = F.col(f"`{col}`").cast("string")
    some = [(v, i) for i, v in enumerate(values) if v is not None]
    known = F.create_map(*[F.lit(x) for v, i in some for x in (v, i)])[text] if some else F.lit(None)
    return F.when(text.isNull(), F.lit(values.index(None)) if None in values else F.lit(None)).otherwise(known).cast("long")


def encode(df: DataFrame, col: str, values: list, out: str) -> DataFrame:
    """``df`` with ``out``, the code of ``col``; a value outside the dictionary has the null code."""
    code = code_of(col, values)
    if code is not None:
        return df.withColumn(out, code)
    text = F.col(f"`{col}`").cast("string")
    null_code = F.lit(values.index(None)) if None in values else F.lit(None)
    key = f"__{out}_value"
    table = df.sparkSession.createDataFrame([(v, i) for i, v in enumerate(values) if v is not None], f"`{key}` string, `{out}` long")
    joined = df.join(F.broadcast(table), text == F.col(key), "left").drop(key)
    return joined.withColumn(out, F.coalesce(out, F.when(text.isNull(), null_code)))


def decode(df: DataFrame, code: str, values: list, out: str, spark_type: str = "string") -> DataFrame:
    """``df`` with ``out``, the value of a code, cast back to its type."""
    table = F.array(*[F.lit(v).cast("string") for v in values])
    return df.withColumn(out, F.element_at(table, (F.col(code) + 1).cast("int")).cast(spark_type))
