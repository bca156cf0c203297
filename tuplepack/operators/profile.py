"""Column classification: one scan for types, ranges and distinct counts, one for the dictionaries."""

from __future__ import annotations

from fractions import Fraction

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tuplepack.functions import dictionary, methods, numeric
from tuplepack.plans.plan import ColumnPlan, TablePlan

MAX_NDV = 4096
#: Numbers on a lattice of more points than this are passed on as they are.
MAX_RANGE = 1 << 40
MAX_DIGITS = 6
_FLAT = (T.BooleanType, T.ByteType, T.ShortType, T.IntegerType, T.LongType, T.FloatType, T.DoubleType, T.DecimalType, T.StringType, T.DateType, T.TimestampType, T.TimestampNTZType)


def statistics(df: DataFrame) -> DataFrame:
    """(col, n, nulls, ndv): counts of each column, the distinct counts approximate, in one aggregation."""
    cols = [f.name for f in df.schema if isinstance(f.dataType, _FLAT)]
    row = df.agg(F.count("*").alias("n"), *[f for i, c in enumerate(cols) for f in (F.count(f"`{c}`").alias(f"c{i}"), F.approx_count_distinct(F.col(f"`{c}`"), 0.02).alias(f"d{i}"))])
    return row.select(F.explode(F.array(*[F.struct(F.lit(c).alias("col"), F.col("n"), (F.col("n") - F.col(f"c{i}")).alias("nulls"), F.col(f"d{i}").alias("ndv")) for i, c in enumerate(cols)])).alias("s")).select("s.*")


def exact_ndv(df: DataFrame, cols: list[str]) -> DataFrame:
    """(col, ndv): exact numbers of distinct non-null values."""
    row = df.agg(*[F.count_distinct(F.col(f"`{c}`")).alias(f"d{i}") for i, c in enumerate(cols)])
    return row.select(F.explode(F.array(*[F.struct(F.lit(c).alias("col"), F.col(f"d{i}").alias("ndv")) for i, c in enumerate(cols)])).alias("s")).select("s.*")


def _kind_of(dtype: T.DataType) -> str:
    if isinstance(dtype, (T.ByteType, T.ShortType, T.IntegerType, T.LongType)):
        return "int"
    if isinstance(dtype, (T.FloatType, T.DoubleType, T.DecimalType)):
        return "decimal"
    if isinstance(dtype, T.DateType):
        return "days"
    if isinstance(dtype, (T.TimestampType, T.TimestampNTZType)):
        return "micros"
    return ""


def plan_columns(df: DataFrame, errors: float | dict | None = None, kinds: dict | None = None, max_ndv: int = MAX_NDV, max_ndv_ratio: float = 0.05, category_ndv: int = 64, head_coverage: float = 0.95, head_max: int = 256, keep_order: bool = True, seen: dict | None = None) -> TablePlan:
    """Classify every column.

    ``errors``: a fraction of the range for all numbers, or by column; a threshold on a categorical
    column raises. ``kinds`` forces kinds by column. Strings and booleans are categories up to
    ``max_ndv`` values (and that share of the rows), above it fallbacks, or heads if a few frequent
    values cover ``head_coverage``. Numbers are numbers; those with few values and no threshold become
    categories only if ``kinds`` says so. Columns of nested types are fallbacks. ``seen`` keeps what the
    passes over ``df`` found, for further plans of the same table.
    """
    seen = {} if seen is None else seen

    def once(make, *key):
        if key not in seen:
            with methods.compiled(df.sparkSession):
                seen[key] = make()
        return seen[key]

    kinds = kinds or {}
    flat = {f.name: f for f in df.schema if isinstance(f.dataType, _FLAT)}
    per = errors if isinstance(errors, dict) else {}
    for c in per:
        if c not in flat or not _kind_of(flat[c].dataType) or kinds.get(c) in ("category", "binary"):
            raise ValueError(f"an error threshold needs a numeric column, not {c}")
    stats = once(lambda: {r.col: r for r in statistics(df).collect()}, "stats") if flat else {}
    numbers = [c for c in flat if _kind_of(flat[c].dataType) and kinds.get(c, "number") == "number"]
    texts = [c for c in flat if c not in numbers and kinds.get(c) != "fallback"]
    plans: dict[str, ColumnPlan] = {}

    # numbers: exact digits of decimals, then range and step on the lattice, each in one aggregation
    decimals = [c for c in numbers if _kind_of(flat[c].dataType) == "decimal"]
    digits: dict[str, int | None] = {}
    if decimals:
        tests = []
        for i, c in enumerate(decimals):
            v = F.col(f"`{c}`").cast("double")
            ok = v.isNull() | ~(F.isnan(v) | (F.abs(v) == float("inf")))
            for d in range(MAX_DIGITS + 1):
                back = F.round(v * F.lit(10**d)) / F.lit(float(10**d))
                if isinstance(flat[c].dataType, T.FloatType):
                    same = back.cast("float") == F.col(f"`{c}`")
                else:
                    same = back == v
                negative_zero = (v == 0) & F.col(f"`{c}`").cast("string").startswith("-")
                tests.append(F.min(F.when(v.isNotNull(), (ok & same & (F.abs(v * F.lit(10**d)) < 2**52) & ~negative_zero).cast("int"))).alias(f"t{i}_{d}"))
        row = once(lambda: df.agg(*tests).first(), "digits", *decimals)
        for i, c in enumerate(decimals):
            digits[c] = next((d for d in range(MAX_DIGITS + 1) if row[f"t{i}_{d}"] in (1, None)), None)
    exprs, chosen = [], []
    for c in numbers:
        kind, lossy = _kind_of(flat[c].dataType), per.get(c, errors if isinstance(errors, (int, float)) else 0) or 0
        if kind == "decimal" and digits[c] is None:
            if not lossy:
                plans[c] = ColumnPlan(c, "fallback", flat[c].dataType.simpleString())
                continue
            digits[c] = MAX_DIGITS
        x = numeric.to_lattice(f"`{c}`", kind, digits.get(c) or 0)
        day = 86_400_000_000
        i = len(chosen)
        chosen.append((c, kind, lossy))
        v = F.col(f"`{c}`").cast("double") if kind in ("int", "decimal") else F.lit(None).cast("double")
        exprs += [F.min(v).alias(f"fl{i}"), F.max(v).alias(f"fh{i}"), F.min(x).alias(f"lo{i}"), F.max(x).alias(f"hi{i}"), F.max(F.when(x.isNotNull(), (F.pmod(x, F.lit(day)) != 0).cast("int"))).alias(f"w{i}"), F.max((F.isnan(F.col(f"`{c}`").cast("double")) | (F.abs(F.col(f"`{c}`").cast("double")) == float("inf"))).cast("int")).alias(f"x{i}") if kind == "decimal" else F.lit(0).alias(f"x{i}")]
    row = once(lambda: df.agg(*exprs).first(), "ranges", *[(c, digits.get(c)) for c, _, _ in chosen]) if exprs else None
    for i, (c, kind, lossy) in enumerate(chosen):
        t = flat[c].dataType.simpleString()
        lo, hi = row[f"lo{i}"], row[f"hi{i}"]
        nulls = stats[c].nulls > 0
        if lo is None or row[f"x{i}"]:
            plans[c] = ColumnPlan(c, "fallback", t)
            continue
        step = 86_400_000_000 if kind == "micros" and row[f"w{i}"] == 0 else 1
        span = (hi - lo) // step
        real = isinstance(flat[c].dataType, (T.FloatType, T.DoubleType))
        width = 2 * int(Fraction(str(lossy)) * span) + 1 if lossy and not real else 0
        n = 0 if not lossy else numeric.bucket_count(lossy) if real else -(-(span + 1) // width)
        if n and (span + 1 <= n or width == 1) and not (real and digits[c] == MAX_DIGITS):
            n = width = 0  # buckets narrower than a lattice step: exact instead
        if lo == hi and not nulls:
            plans[c] = ColumnPlan(c, "constant", t, lattice=kind, digits=digits.get(c) or 0, lo=lo, hi=hi)
        elif not n and (span > MAX_RANGE or span + 1 > 4 * stats[c].n and stats[c].ndv > 0.9 * stats[c].n):
            plans[c] = ColumnPlan(c, "fallback", t)
        else:
            plans[c] = ColumnPlan(c, "number", t, lattice=kind, digits=digits.get(c) or 0, lo=lo, hi=hi, step=step, err=lossy if n else 0.0, buckets=n, width=width, flo=row[f"fl{i}"] or 0.0, fhi=row[f"fh{i}"] or 0.0, nullable=nulls)

    small = [c for c in texts if stats[c].ndv <= 1.1 * max_ndv and (stats[c].ndv <= max(2, max_ndv_ratio * stats[c].n) or stats[c].ndv <= category_ndv or kinds.get(c))]
    words = once(lambda: dictionary.collect(dictionary.fit(df, small), 2 * max_ndv), "words", max_ndv, *small) if small else {}
    large = [c for c in texts if c not in small or len(words.get(c, ())) > max_ndv]
    # a column with values of its own in most rows can't have a head
    skewed = [c for c in large if stats[c].ndv <= 0.6 * stats[c].n + 2 * head_max]
    frequent = once(lambda: dictionary.heads(df, skewed, head_coverage, head_max), "heads", head_coverage, head_max, *skewed)
    heads = {c: [v for v, _ in found] for c, found in frequent.items()}
    covered = {c: sum(n for _, n in found) for c, found in frequent.items()}
    for c in texts:
        t = flat[c].dataType.simpleString()
        if words.get(c) and c not in large:
            v = words[c]
            kind = "constant" if len(v) <= 1 else "binary" if len(v) == 2 else "category"
            plans[c] = ColumnPlan(c, kind, t, values=v, nullable=None in v)
        elif covered.get(c, 0) and covered[c] >= 0.5 * stats[c].n and covered.get(c, 0) > 4 * len(heads[c]):
            plans[c] = ColumnPlan(c, "head", t, values=heads[c], nullable=True)
        else:
            plans[c] = ColumnPlan(c, "fallback", t)
    return TablePlan([plans.get(f.name) or ColumnPlan(f.name, "fallback", f.dataType.simpleString()) for f in df.schema], keep_order)
