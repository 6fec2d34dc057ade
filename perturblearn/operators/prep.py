"""Keys, splits, scaling and the reduction of (features, class) to one vector."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from perturblearn.functions import keyed
from perturblearn.functions import vectors as V


def keyed_rows(df: DataFrame, codes: Sequence[Column], name: str = "rec_id") -> DataFrame:
    """`df` with a key from integer-coded columns; equal rows are told apart by a counter.

    The counter costs one shuffle of the rows by their hash; equal rows are alike, so any order of them will do.
    """
    digest = F.md5(F.concat_ws("|", *[c.cast("string") for c in codes]))
    counter = F.row_number().over(Window.partitionBy("__digest").orderBy("__digest"))
    return df.withColumn("__digest", digest).withColumn(name, F.concat_ws("#", "__digest", counter.cast("string"))).drop("__digest")


def split(rec_id: Column | str = "rec_id", parts: int = 10) -> Column:
    """Whether a record is of the test part, one in `parts`."""
    return keyed.hash52("split", F.col(rec_id) if isinstance(rec_id, str) else rec_id) % parts == 0


def fit_bounds(df: DataFrame, d: int, vec: str = "x") -> tuple[list[float], list[float]]:
    """Least and greatest value of each feature: 2d numbers come to the driver. A global query, so not private; declare
    public bounds where that matters."""
    row = df.agg(*[F.min(F.col(vec)[i]).alias(f"a{i}") for i in range(d)], *[F.max(F.col(vec)[i]).alias(f"b{i}") for i in range(d)]).first()
    return [row[f"a{i}"] or 0.0 for i in range(d)], [row[f"b{i}"] or 0.0 for i in range(d)]


def scale(vec: Column, low: Sequence[float], high: Sequence[float], clip: bool = False) -> Column:
    """Each feature to [0, 1] by its bounds, a constant one to 0. Test values may fall outside unless clipped."""
    out = F.zip_with(F.zip_with(vec, V.literal(low), lambda x, a: x - a), V.literal([b - a for a, b in zip(low, high, strict=True)]), lambda x, w: F.when(w > 0, x / w).otherwise(0.0))
    return F.transform(out, lambda x: F.least(F.greatest(x, F.lit(0.0)), F.lit(1.0))) if clip else out


def unit(vec: Column, norm: str = "l1") -> Column:
    """Length 1 in the norm; a zero vector stays."""
    return V.let(V.norm(vec, norm), lambda length: F.transform(vec, lambda x: F.when(length > 0, x / length).otherwise(x)))


def signed(vec: Column, y: Column) -> Column:
    """The only thing that linear learners read of a record."""
    return F.transform(vec, lambda x: x * y)


def with_bias(vec: Column) -> Column:
    """A constant feature, to be added before unit scaling."""
    return F.concat(vec, F.array(F.lit(1.0)))


def filled(vec: Column, low: Sequence[float], high: Sequence[float]) -> Column:
    """Null and NaN features replaced by the middle of their public bounds, which tells nothing of the record."""
    return F.zip_with(vec, V.literal([(a + b) / 2 for a, b in zip(low, high, strict=True)]), lambda x, m: F.when(x.isNull() | F.isnan(x), m).otherwise(x))


def fault(vec: str = "x", label: str = "label", rec_id: str = "rec_id") -> Column:
    """Why a record can't be used, or null: no_id, no_label, no_vector, no_feature (a null or NaN one)."""
    bad = F.exists(vec, lambda x: x.isNull() | F.isnan(x))
    return F.when(F.col(rec_id).isNull(), "no_id").when(F.col(label).isNull(), "no_label").when(F.col(vec).isNull(), "no_vector").when(bad, "no_feature")


def usable(df: DataFrame, vec: str = "x", label: str = "label", rec_id: str = "rec_id") -> DataFrame:
    """The records that have all that learners read; `refused` counts the others."""
    return df.where(fault(vec, label, rec_id).isNull())


def refused(df: DataFrame, vec: str = "x", label: str = "label", rec_id: str = "rec_id") -> DataFrame:
    """reason, records: how many are left out, and why."""
    return df.withColumn("reason", fault(vec, label, rec_id)).where("reason is not null").groupBy("reason").agg(F.count("*").alias("records"))


def one_vs_rest(df: DataFrame, classes: Sequence, label: str = "label") -> DataFrame:
    """A row for each class with y = 1 for its own records, -1 for others; two classes need one row (the second is 1).

    Records without label are left out (count them with `refused`): a guess would be published as a fact. A label that
    is no class stops the job.
    """
    if len(classes) < 2:
        raise ValueError("a classifier needs two classes")
    known = df.where(F.col(label).isNotNull())
    stop = F.raise_error(F.concat(F.lit("a label is none of the classes: "), F.col(label).cast("string"))).cast("double")
    sign = lambda c: F.when(F.col(label) == F.lit(c), 1.0).when(F.col(label).isin(*[k for k in classes if k != c]), -1.0).otherwise(stop)
    if len(classes) == 2:
        return known.withColumn("class", F.lit(1).cast("long")).withColumn("y", sign(classes[1]))
    told = F.array(*[F.struct(F.lit(i).cast("long").alias("class"), sign(c).alias("y")) for i, c in enumerate(classes)])
    return known.withColumn("__c", F.explode(told)).withColumn("class", F.col("__c.class")).withColumn("y", F.col("__c.y")).drop("__c")


def max_norm(df: DataFrame, vec: str = "x", norm: str = "l1") -> DataFrame:
    """One row with the greatest norm: sensitivity without unit scaling is twice that. A global query, not private."""
    return df.agg(F.max(V.norm(F.col(vec), norm)).alias("max_norm"))


def assign_nodes(df: DataFrame, k: int, rec_id: str = "rec_id", buckets: int = 1) -> DataFrame:
    """`df` with node_id and slot: nodes of k records in hash order, within each of `buckets` hash buckets, whose last
    node can be short. More buckets spread the ordering over tasks: one for some million records."""
    order = keyed.hash52("node", F.col(rec_id))
    place = F.row_number().over(Window.partitionBy("__bucket").orderBy("__order", rec_id)) - 1
    dealt = df.withColumn("__order", order).withColumn("__bucket", F.pmod(F.col("__order"), F.lit(buckets))).withColumn("__place", place)
    node = F.concat_ws(":", F.col("__bucket").cast("string"), F.floor(F.col("__place") / k).cast("string"))
    return dealt.withColumn("node_id", node).withColumn("slot", (F.col("__place") % k).cast("long")).drop("__order", "__bucket", "__place")
