"""Mixing sources to target weights by hash-threshold histograms, without sorting documents.

Words are summed by source and leading hash bits; the bucket in which a source's budget runs out is the only one
that the next level looks into, with the next bits. After the last level each source has one threshold, and a
document is taken once more than its source's whole copies if its hash is not above it. DataFrame functions only.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from perturblearn.llm.common import materialize, text_of

#: Bits of the 60-bit hash that each level looks at. Below the last but one, a bucket has about one document in 2^36.
LEVELS = (12, 12, 12, 24)
BITS = sum(LEVELS)
WORDS = r"[^\x20\x09-\x0D]+"


def n_words(text: Column) -> Column:
    """Words of a text, null having none."""
    return F.coalesce(F.regexp_count(text, F.lit(WORDS)), F.lit(0)).cast("long")


def hash60(*parts: Column) -> Column:
    """60 bits of the MD5 of the parts joined by bars; null parts are empty."""
    joined = F.concat_ws("|", *[F.coalesce(p.cast("string"), F.lit("")) for p in parts])
    return F.conv(F.substring(F.md5(joined), 1, BITS // 4), 16, 10).cast("long")


def source_targets(sizes: DataFrame, weights: tuple[int, ...], cap: int) -> DataFrame:
    """source, source_size, weight, target. `sizes` has source and size.

    One row a source goes through single-task windows (an order of all sources is asked for), after the sums.
    Filling to equal levels has a closed form: with sources by (cap x size / weight), the level is the largest of
    (all - caps before) / (weights from here on).
    """
    every = Window.orderBy(F.col("source").asc_nulls_last())
    whole = Window.partitionBy()
    by_ratio = Window.orderBy((F.col("source_size") * cap / F.col("weight")).asc(), F.col("source").asc_nulls_last())
    rank = (F.row_number().over(every) - 1) % len(weights)
    per_source = sizes.groupBy("source").agg(F.sum("size").alias("source_size"))
    ranked = per_source.withColumn("weight", F.element_at(F.array(*[F.lit(w) for w in weights]), (rank + 1).cast("int")).cast("long"))
    level = (F.sum("source_size").over(whole) - F.coalesce(F.sum(F.col("source_size") * cap).over(by_ratio.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))) / F.sum("weight").over(by_ratio.rowsBetween(0, Window.unboundedFollowing))
    levelled = ranked.withColumn("level", level).withColumn("level", F.max("level").over(whole))
    target = F.least((F.col("source_size") * cap).cast("double"), F.col("level") * F.col("weight"))
    return levelled.select("source", "source_size", "weight", target.alias("target"))


def thresholds(sizes: DataFrame, targets: DataFrame) -> DataFrame:
    """source, source_size, weight, target, copies, last: every document counts `copies` times, once more if its hash <= last."""
    copies = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(0).cast("long")
    found = targets.withColumn("copies", copies).withColumn("rest", F.col("target") - F.col("copies") * F.col("source_size"))
    found = found.withColumns({"before": F.lit(0).cast("long"), "prefix": F.lit(0).cast("long")})
    left = BITS
    for bits in LEVELS:
        left -= bits
        s, t = sizes.where("size > 0").alias("s"), found.alias("t")
        inside = F.col("s.source").eqNullSafe(F.col("t.source")) & (F.shiftright(F.col("s.h"), left + bits) == F.col("t.prefix"))
        keys = ["source", "source_size", "weight", "target", "copies", "rest", "before"]
        buckets = s.join(t, inside).groupBy(*[F.col(f"t.{k}").alias(k) for k in keys], F.shiftright(F.col("s.h"), left).alias("bucket")).agg(F.sum("s.size").alias("here"))
        so_far = Window.partitionBy("source").orderBy("bucket").rowsBetween(Window.unboundedPreceding, 0)
        upto = buckets.withColumn("upto", F.col("before") + F.sum("here").over(so_far))
        if left:
            at = upto.where("upto > rest and upto - here <= rest")
            found = at.select(*keys[:-1], (F.col("upto") - F.col("here")).alias("before"), F.col("bucket").alias("prefix"))
        else:
            # The document in which the budget runs out is taken if that comes nearer to it.
            at = upto.where("upto > rest and upto - here <= rest")
            found = at.select("source", F.when(F.col("upto") - F.col("rest") < F.col("rest") - F.col("upto") + F.col("here"), F.col("bucket")).otherwise(F.col("bucket") - 1).alias("last"))
    all_of = targets.withColumn("copies", copies).alias("a")
    return all_of.join(found.alias("f"), F.col("a.source").eqNullSafe(F.col("f.source")), "left").select("a.*", F.coalesce("f.last", F.lit(-1)).alias("last"))


def mix(docs: DataFrame, weights: tuple[int, ...] = (5, 2, 1), cap: int = 3, key: str = "doc_id", source: str = "source", text: str = "text") -> DataFrame:
    """All rows and columns of `docs` with size, source_size, target, copies and taken.

    Sources by code point with null last have the weights in turn. Their targets share the words of all documents by
    weight, none above `cap` times its source's words; what is above goes to the others. `copies` says how often the
    mix has a document, 0 to `cap`; taken = copies x size. A source's taken words miss its target by less than the
    document in which the budget runs out, or than the rows that share its key and size.

    Null text has no words and is never taken; a null key is hashed as empty; repeated rows share one fate. A source
    with no words has target 0. An empty table gives an empty one. Clashing columns of `docs` are replaced.
    """
    made = ["size", "source_size", "target", "copies", "taken"]
    kept = docs.drop(*made)
    sized = kept.withColumn("size", n_words(F.col(f"`{text}`"))).withColumn("__h", hash60(F.col(f"`{key}`"), F.col("size")))
    narrow = materialize(sized.select(F.col(f"`{source}`").alias("source"), "size", F.col("__h").alias("h")), "mix-sizes")
    limits = materialize(thresholds(narrow, source_targets(narrow, weights, cap)), "mix-thresholds").alias("m")
    joined = sized.alias("d").join(limits, F.col(f"d.`{source}`").eqNullSafe(F.col("m.source")), "left")
    times = (F.col("m.copies") + (F.col("d.__h") <= F.col("m.last")).cast("long")).alias("copies")
    return joined.select(*[F.col(f"d.`{c}`") for c in kept.columns], F.col("d.size").alias("size"), F.col("m.source_size").alias("source_size"), F.col("m.target").alias("target"), times).withColumn("taken", F.col("copies") * F.col("size"))


ORACLE = r"""
WITH s AS (SELECT doc_id, source, COALESCE(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::BIGINT AS size FROM {docs}),
h AS (SELECT *, ('0x' || substr(md5(COALESCE(doc_id::VARCHAR, '') || '|' || size::VARCHAR), 1, 15))::BIGINT AS h FROM s),
p AS (SELECT source, sum(size)::BIGINT AS source_size FROM h GROUP BY source),
w AS (SELECT *, CASE (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 WHEN 0 THEN 5 WHEN 1 THEN 2 ELSE 1 END AS weight FROM p),
l AS (SELECT *, (sum(source_size) OVER () - COALESCE(sum(source_size * 3) OVER (ORDER BY source_size * 3 / weight, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))::DOUBLE
      / (sum(weight) OVER (ORDER BY source_size * 3 / weight, source NULLS LAST ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING))::DOUBLE AS level FROM w),
t AS (SELECT source, source_size, least((source_size * 3)::DOUBLE, max(level) OVER () * weight) AS target FROM l),
c AS (SELECT *, CASE WHEN source_size > 0 THEN floor(target / source_size)::BIGINT ELSE 0 END AS copies FROM t),
r AS (SELECT h.doc_id, h.size, c.source_size, c.target, c.copies, c.target - c.copies * c.source_size AS rest,
      sum(h.size) OVER (PARTITION BY h.source ORDER BY h.h RANGE BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS upto,
      sum(h.size) OVER (PARTITION BY h.source, h.h) AS here
      FROM h JOIN c ON h.source IS NOT DISTINCT FROM c.source)
SELECT doc_id, size, source_size, target, size * (copies + CASE WHEN size > 0 AND (upto <= rest OR (upto - here <= rest AND upto - rest < rest - upto + here)) THEN 1 ELSE 0 END)::BIGINT AS taken FROM r
"""
