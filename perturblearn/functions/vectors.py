"""Vectors as ARRAY<DOUBLE> columns."""

from __future__ import annotations

from collections.abc import Callable, Sequence

from pyspark.sql import Column
from pyspark.sql import functions as F


def let(value: Column, of: Callable[[Column], Column]) -> Column:
    """`of` a value that is worked out once: in a lambda's body an outer expression is worked out for each element."""
    return F.get(F.transform(F.array(value), of), F.lit(0))


def vector(*values: Column | float) -> Column:
    return F.array(*[(v if isinstance(v, Column) else F.lit(float(v))).cast("double") for v in values])


def literal(values: Sequence[float]) -> Column:
    return F.array(*[F.lit(float(v)) for v in values])


def total(v: Column) -> Column:
    return F.aggregate(v, F.lit(0.0), lambda acc, x: acc + x)


def dot(a: Column, b: Column) -> Column:
    return total(F.zip_with(a, b, lambda x, y: x * y))


def times(v: Column, by: Column | float) -> Column:
    return F.transform(v, lambda x: x * by)


def plus(a: Column, b: Column) -> Column:
    return F.zip_with(a, b, lambda x, y: x + y)


def norm(v: Column, kind: str = "l1") -> Column:
    if kind == "l1":
        return total(F.transform(v, F.abs))
    if kind == "l2":
        return F.sqrt(total(F.transform(v, lambda x: x * x)))
    if kind == "linf":
        return F.coalesce(F.array_max(F.transform(v, F.abs)), F.lit(0.0))
    raise ValueError(f"unknown norm {kind}")


def angle(a: Column, b: Column) -> Column:
    """Angle in radians; null if either vector is zero."""
    return F.acos(F.greatest(F.lit(-1.0), F.least(F.lit(1.0), F.try_divide(dot(a, b), norm(a, "l2") * norm(b, "l2")))))


def dims(df, vec: str, *keep: str, name: str = "value"):
    """One row for each dimension, counted from 1."""
    return df.select(*keep, F.posexplode(vec).alias("dim", name)).withColumn("dim", (F.col("dim") + 1).cast("long"))
