"""Document fingerprints by winnowing. DataFrame functions only.

Hashes of runs of `GRAM` words; of each `WINDOW` consecutive ones the least is chosen, the rightmost of equal ones.
Any run of GRAM + WINDOW - 1 words that two texts share gives both the same chosen hash, and the position is kept.
A hash and the complement of its position make one long, so that the least of a window is both at once, and windows
are built by doubling: the least of 2n longs is the lesser of two leasts of n. Everything is an array expression over
one row's words.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from perturblearn.llm.common import text_of

GRAM = 5
WINDOW = 8
#: Positions take 31 bits (a string has less than 2^30 words), hashes 32.
PLACES = (1 << 31) - 1
#: Rows of an ordering bucket, about; buckets at most (what is broadcast has one row for each).
BUCKET_ROWS = 20_000
MOST_BUCKETS = 1 << 16
QUANTILES = 64


def let(value: Column, then: Callable[[Column], Column]) -> Column:
    """`then` of a value that is computed once, however often it is used."""
    return F.get(F.transform(F.array(value), then), F.lit(0))


def words_of(text: Column) -> Column:
    return F.filter(F.split(text, r"[\x20\x09-\x0D]+"), lambda w: w != "")


def least_of(packed: Column, window: int) -> Column:
    """Least of each `window` consecutive longs; of all if there are fewer."""

    def halved(step: int) -> Callable[[Column], Column]:
        return lambda a: F.transform(a, lambda x, i: F.least(x, F.coalesce(F.get(a, i + step), x)))

    size, made = 1, packed
    while size < window:
        step = min(size, window - size)
        made = let(made, halved(step))
        size += step
    return let(made, lambda a: F.slice(a, F.lit(1), F.greatest(F.size(a) - (window - 1), F.least(F.size(a), F.lit(1)))))


def chosen(text: Column, gram: int = GRAM, window: int = WINDOW) -> Column:
    """Longs of hash and position by position; a text of fewer than `gram` words has one gram, one without words none."""
    if gram < 1 or window < 1:
        raise ValueError("gram and window are 1 at least")

    def packed(words: Column) -> Column:
        def one(w: Column, i: Column) -> Column:
            hashed = F.xxhash64(w, *[F.get(words, i + k) for k in range(1, gram)])
            return F.shiftleft(hashed.bitwiseAND(F.lit(0xFFFFFFFF)), 31).bitwiseOR(F.lit(PLACES) - i)

        return F.transform(F.slice(words, F.lit(1), F.greatest(F.size(words) - (gram - 1), F.least(F.size(words), F.lit(1)))), one)

    return F.array_distinct(least_of(let(words_of(text), packed), window))


def hashes(picked: Column) -> Column:
    return F.transform(picked, lambda c: F.shiftrightunsigned(c, 31))


def positions(picked: Column) -> Column:
    return F.transform(picked, lambda c: F.lit(PLACES) - c.bitwiseAND(F.lit(PLACES)))


def likeness(a: Column, b: Column) -> Column:
    """Shared hashes over all hashes of two fingerprints (arrays of hashes); 1 if both are empty."""
    return let(F.size(F.array_union(a, b)), lambda n: F.when(n == 0, 1.0).otherwise(F.size(F.array_intersect(a, b)) / n))


def as_text(hashed: Column) -> Column:
    """Hashes in turn, eight hexadecimal digits each."""
    return F.array_join(F.transform(hashed, lambda h: F.lower(F.lpad(F.hex(h), 8, "0"))), "")


def fingerprint(docs: DataFrame, text: str = "text", name: str = "fingerprint", gram: int = GRAM, window: int = WINDOW) -> DataFrame:
    """`docs` with `name`: an array of (hash, position of the gram's first word).

    Null and empty texts have an empty array; texts of any length are taken whole; equal texts have equal arrays. A
    column called `name` is replaced.
    """
    picked = chosen(text_of(F.col(f"`{text}`")), gram, window)
    return docs.withColumn(name, F.transform(picked, lambda c: F.struct(F.shiftrightunsigned(c, 31).alias("hash"), (F.lit(PLACES) - c.bitwiseAND(F.lit(PLACES))).alias("position"))))


def in_order(docs: DataFrame, key: str) -> DataFrame:
    """`docs` with __bucket, such that keys rise with it, and for each bucket also the row that follows its last one
    (__own false). Rows of one key follow each other by __tie. Nulls come first; after the last comes the first."""
    rows = docs.agg(F.count("*").alias("n"), F.min(key).alias("low"), F.max(key).alias("high"), F.percentile_approx(key, [k / QUANTILES for k in range(1, QUANTILES)]).alias("q")).first()
    if not rows.n:
        return docs.withColumn("__bucket", F.lit(0)).withColumn("__own", F.lit(True))
    per = max(1, min(MOST_BUCKETS, rows.n // BUCKET_ROWS + 1) // QUANTILES)
    bounds = sorted({rows.low, rows.high, *(rows.q or [])} - {None}) or [0]
    if rows.n <= BUCKET_ROWS:
        bounds, per = bounds[:1], 1
    bound = F.array(*[F.lit(b).cast("long") for b in bounds])
    which = F.greatest(F.size(F.filter(bound, lambda b: b <= F.col(key))), F.lit(1))
    low, high = F.element_at(bound, which), F.coalesce(F.get(bound, which), F.lit(bounds[-1] + 1).cast("long"))
    inner = F.least(F.floor((F.col(key) - low).cast("double") / F.greatest(high - low, F.lit(1)).cast("double") * per), F.lit(per - 1)).cast("int")
    bucketed = docs.withColumn("__bucket", F.when(F.col(key).isNull(), -1).otherwise(which * per + inner))
    firsts = bucketed.groupBy("__bucket").agg(F.min(F.struct(F.col(key).alias("k"), F.col("__tie").alias("t"))).alias("first"))
    every = Window.orderBy("__bucket")
    first_bucket, last_bucket = F.min("__bucket").over(Window.partitionBy()), F.max("__bucket").over(Window.partitionBy())
    before = firsts.select("__bucket", "first", F.coalesce(F.lag("__bucket").over(every), F.when(F.col("__bucket") == first_bucket, last_bucket)).alias("__before"))
    joined = bucketed.join(F.broadcast(before), "__bucket")
    leads = F.col(key).eqNullSafe(F.col("first.k")) & (F.col("__tie") == F.col("first.t"))
    places = F.when(leads, F.array(F.struct(F.col("__bucket").alias("b"), F.lit(True).alias("own")), F.struct(F.col("__before").alias("b"), F.lit(False).alias("own")))).otherwise(F.array(F.struct(F.col("__bucket").alias("b"), F.lit(True).alias("own"))))
    spread = joined.withColumn("__place", F.explode(places))
    wrapped = F.when(~F.col("__place.own") & (F.col("__place.b") >= F.col("__bucket")), 2).when(~F.col("__place.own"), 1).otherwise(0)
    return spread.withColumn("__late", wrapped).withColumn("__own", F.col("__place.own")).withColumn("__bucket", F.col("__place.b")).drop("__place", "first", "__before")


def compare_with_edits(docs: DataFrame, key: str = "doc_id", text: str = "text", gram: int = GRAM, window: int = WINDOW) -> DataFrame:
    """One row a document: key, n_chars, edited (text), picked, edited_picked, next_picked (arrays of longs as `chosen`).

    The edited text has the last quarter of the code points, rounded down, replaced by the first as many of the next
    document by key, or all if it has fewer; after the last comes the first, and a lone document follows itself. Null
    text is empty. Null keys come first; rows of one key follow each other by the hash of their text, equal rows in any
    order. No documents give no rows. Texts are shuffled once, by bucket of the key.
    """
    source = docs.select(F.col(f"`{key}`").cast("long").alias("k"), text_of(F.col(f"`{text}`")).alias("t")).withColumn("__tie", F.xxhash64("t"))
    ordered = in_order(source, "k")
    if "__late" not in ordered.columns:
        ordered = ordered.withColumn("__late", F.lit(0))
    dealt = ordered.repartition("__bucket").withColumn("picked", chosen(F.col("t"), gram, window))
    turn = Window.partitionBy("__bucket").orderBy("__late", F.col("k").asc_nulls_first(), "__tie")
    led = dealt.withColumns({"next_t": F.lead("t").over(turn), "next_picked": F.lead("picked").over(turn)}).where("__own")
    n = F.char_length("t")
    quarter = F.floor(n / 4).cast("int")
    edited = F.concat(F.substring(F.col("t"), F.lit(1), n - quarter), F.substring(F.coalesce("next_t", "t"), F.lit(1), quarter))
    out = led.select(F.col("k").alias(key), n.cast("long").alias("n_chars"), edited.alias("edited"), "picked", F.coalesce("next_picked", "picked").alias("next_picked"))
    return out.withColumn("edited_picked", chosen(F.col("edited"), gram, window))
