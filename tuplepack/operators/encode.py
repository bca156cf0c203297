"""Tables as codes: every modelled column becomes an integer column ``x_<number>``, and back."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tuplepack.functions import dictionary, numeric
from tuplepack.plans.plan import ColumnPlan, TablePlan


def number_code(p: ColumnPlan) -> Column:
    """Position on the lattice, or bucket number, counted from 0."""
    if p.buckets and not p.width:
        return numeric.quantize(f"`{p.name}`", p.flo, p.fhi, p.err)
    x = numeric.to_lattice(f"`{p.name}`", p.lattice, p.digits) - F.lit(p.lo)
    per = p.step * (p.width or 1)
    return F.floor(x / F.lit(per)).cast("long") if per > 1 else x


def number_value(p: ColumnPlan, code: Column) -> Column:
    """The value of a code: the lattice point, the middle one of an integral bucket, or a float bucket's midpoint."""
    if p.buckets and not p.width:
        return numeric.bucket_midpoint(code, p.flo, p.fhi, p.err).cast(p.spark_type)
    if p.width:
        last = (p.hi - p.lo) // p.step
        code = F.least(code * F.lit(p.width) + F.lit(p.width // 2), F.lit(last))
    return numeric.from_lattice(code * F.lit(p.step) + F.lit(p.lo), p.lattice, p.spark_type, p.digits)


def encode_table(df: DataFrame, plan: TablePlan, carry: list[str] | None = None) -> DataFrame:
    """``x_0`` ... of the modelled columns; ``e_<i>``: the value itself where no code stands for it; ``carry`` as is.

    A null number has the code -1 and is an escape; so is a value outside the dictionary or the range.
    A value outside a head has the head's last code and is an escape too.
    """
    out, cols = df, []  # one projection over the table: plans of many columns are analysed once
    for i, p in enumerate(plan.modelled):
        raw = F.col(f"`{p.name}`")
        if p.kind == "number":
            image = numeric.to_lattice(f"`{p.name}`", p.lattice, p.digits)
            if p.buckets and not p.width:
                inside = raw.isNotNull() & (raw.cast("double") >= p.flo) & (raw.cast("double") <= p.fhi)
            else:
                inside = raw.isNotNull() & (image >= p.lo) & (image <= p.hi)
            if p.lattice == "decimal" and not p.buckets:
                inside &= numeric.from_lattice(image, p.lattice, p.spark_type, p.digits) == raw
            x = F.when(inside, number_code(p)).otherwise(F.lit(-1)).cast("long")
            miss = ~F.coalesce(inside, F.lit(False))
        else:
            code = dictionary.code_of(p.name, p.values)
            if code is None:
                out = dictionary.encode(out, p.name, p.values, f"__x_{i}")
                code = F.col(f"__x_{i}")
            miss = code.isNull()
            x = F.coalesce(code, F.lit(len(p.values) if p.kind == "head" else -1))
        cols += [x.alias(f"x_{i}"), F.when(miss, raw).alias(f"e_{i}")]
    return out.select(*(carry or []), *cols)


def decode_table(codes: DataFrame, plan: TablePlan, columns: list[str] | None = None) -> DataFrame:
    """The table's columns, in order, from ``x_``, ``e_`` and the fallback columns."""
    made, names = {}, []
    for i, p in enumerate(plan.modelled):
        if columns is not None and p.name not in columns:
            continue
        x = F.col(f"x_{i}")
        coded = (x >= 0) & (x < (p.nodes - (p.kind == "head")))
        if p.kind == "number":
            value = number_value(p, x)
        else:
            table = F.array(*[F.lit(v).cast("string") for v in p.values])
            value = F.get(table, x.cast("int")).cast(p.spark_type)
        made[i] = F.when(coded, value).otherwise(F.col(f"e_{i}"))
    at = {p.name: i for i, p in enumerate(plan.modelled)}
    for p in plan.columns:
        if columns is not None and p.name not in columns:
            continue
        if p.kind == "constant":
            value = numeric.from_lattice(F.lit(p.lo), p.lattice, p.spark_type, p.digits) if not p.values else F.lit(p.values[0]).cast(p.spark_type)
            names.append(value.alias(p.name))
        elif p.kind == "fallback":
            names.append(F.col(f"`{p.name}`"))
        else:
            names.append(made[at[p.name]].alias(p.name))
    return codes.select(*names)
