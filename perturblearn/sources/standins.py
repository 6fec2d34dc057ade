"""Labelled records made of the given tables: rec_id, x, label, is_test."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from perturblearn.functions import keyed
from perturblearn.functions import vectors as V
from perturblearn.operators import prep
from perturblearn.sources.tables import table

# The law of the artificial set.
MEANS = {-1: (0.0, 10.0), 1: (10.0, 0.0)}

LETTERS = "abcdefghijklmnopqrstuvwxyz"
ACCENTED = "éèçàñáíóöüß"
MARKS = ".,;:!?@#$%&*|"


def _finish(df: DataFrame) -> DataFrame:
    return df.withColumn("is_test", prep.split("rec_id"))


def gaussians(spark: SparkSession, rows: int | DataFrame = 22_000, seed: int = 0) -> DataFrame:
    """Two classes around (0, 10) and (10, 0) with deviation 1, from hashed normals, half of the rows each. `rows`: how many,
    or records (id, label) to which the law gives features."""
    given = spark.range(rows) if isinstance(rows, int) else rows
    y = F.when(F.col("id") % 2 == 0, -1).otherwise(1) if isinstance(rows, int) else F.col("label")
    draw = lambda j: keyed.normal_of(keyed.uniform("gauss", seed, F.col("id"), j, "u"), keyed.uniform("gauss", seed, F.col("id"), j, "v"))
    x = F.array(*[F.when(y < 0, MEANS[-1][j]).otherwise(MEANS[1][j]) + draw(j + 1) for j in range(2)])
    return _finish(given.select(F.col("id").cast("string").alias("rec_id"), x.alias("x"), y.alias("label")))


def line_value(spark: SparkSession, sf_dir: str, label: str = "planted", keep: tuple[str, ...] = ()) -> DataFrame:
    """Four numbers of an order line; whether its price share is above its quantity share, or (flag) its return flag.
    Columns to `keep` stay beside."""
    cols = ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate"]
    cents = [F.round(F.col(c) * 100).cast("long") for c in cols[4:8]]
    day = F.date_diff(F.col("l_shipdate").cast("date"), F.lit("1970-01-01").cast("date"))
    rows = prep.keyed_rows(table(spark, sf_dir, "lineitem").select(*cols), [*[F.col(c) for c in cols[:4]], *cents, F.col(cols[8]), F.col(cols[9]), day])
    planted = F.when(F.col("l_extendedprice") / 105000 > F.col("l_quantity") / 50, 1).otherwise(-1)
    told = planted if label == "planted" else F.when(F.col("l_returnflag") == "R", 1).otherwise(-1)
    return _finish(rows.select("rec_id", F.array(*cols[4:8]).alias("x"), told.alias("label"), *keep))


def text_features(text: Column) -> Column:
    """57 shares and rates of a text: letters, accents, digits, marks, lengths, words."""
    n = F.greatest(F.length(text), F.lit(1)).cast("double")
    without = lambda c: F.length(text) - F.length(F.replace(text, F.lit(c)))
    digits = sum((without(str(i)) for i in range(1, 10)), without("0"))
    spaces, lines = without(" "), without("\n")
    words = (spaces + lines + 1).cast("double")
    shares = [*((without(c) + without(c.upper())) / n for c in LETTERS), *(without(c) / n for c in ACCENTED), digits / n, *(without(c) / n for c in MARKS)]
    frequent = [(F.length(text) - F.length(F.replace(text, F.lit(f" {w} ")))) / n for w in ("the", "de", "der")]
    return F.array(*shares, F.log(n), n / words, lines / n, *frequent)


def doc_quality(spark: SparkSession, sf_dir: str, label: str = "quality") -> DataFrame:
    """Text features of labelled documents; quality or toxic as the class."""
    docs, labels = table(spark, sf_dir, "documents").select("doc_id", "text"), table(spark, sf_dir, "labels").where(F.col(label).isNotNull()).select("doc_id", label)
    joined = docs.join(labels, "doc_id").where(F.col("text").isNotNull())
    return _finish(joined.select(F.col("doc_id").cast("string").alias("rec_id"), text_features(F.col("text")).alias("x"), F.when(F.col(label) == 1, 1).otherwise(-1).alias("label")))


def doc_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").where("lang is not null and text is not null")
    return _finish(docs.select(F.col("doc_id").cast("string").alias("rec_id"), text_features(F.col("text")).alias("x"), F.col("lang").alias("label")))


def event_weekday(spark: SparkSession, sf_dir: str, keep: tuple[str, ...] = ()) -> DataFrame:
    """Harmonics of weekly and daily phase, value, props and user: 19 features; weekday from 0 (Monday). Columns to
    `keep` stay beside."""
    seconds = F.date_diff(F.col("ts").cast("date"), F.lit("1970-01-01").cast("date")).cast("double") * 86400 + F.hour("ts") * 3600 + F.minute("ts") * 60
    wave = lambda period, k: [f(F.lit(2 * math.pi * k) * (seconds / period - F.floor(seconds / period))) for f in (F.sin, F.cos)]
    weekly = [w for k in (1, 2, 3) for w in wave(604800.0, k)]
    daily = [w for k in (1, 2, 3, 4, 5) for w in wave(86400.0, k)]
    other = [F.coalesce("value", F.lit(0.0)), F.coalesce(F.get_json_object("props", "$.k").cast("double"), F.lit(0.0)), F.col("user_id").cast("double")]
    rows = table(spark, sf_dir, "events")
    return _finish(rows.select(F.col("event_id").cast("string").alias("rec_id"), V.vector(*weekly, *daily, *other).alias("x"), F.weekday("ts").alias("label"), *keep))


def embeddings(spark: SparkSession, sf_dir: str, label: str = "planted") -> DataFrame:
    """64 coordinates; the greatest of the first ten (planted), or the given label as a negative control."""
    x = F.transform("embedding", lambda v: v.cast("double"))
    rows = table(spark, sf_dir, "embeddings").select("vec_id", x.alias("x"), F.col("label").alias("given"))
    first = F.slice("x", 1, 10)
    told = (F.array_position(first, F.array_max(first)) - 1).cast("int") if label == "planted" else F.col("given")
    return _finish(rows.select(F.col("vec_id").cast("string").alias("rec_id"), "x", told.alias("label")))


def normalized(df: DataFrame, d: int, norm: str = "l1", bounds: tuple | None = None, clip: bool = False, bias: bool = False) -> DataFrame:
    """`df` with u: scaled by bounds of its training part (or given, public ones) and brought to unit length."""
    low, high = bounds or prep.fit_bounds(df.where(~F.col("is_test")), d)
    scaled = prep.scale(F.col("x"), low, high, clip)
    scaled = prep.with_bias(scaled) if bias else scaled
    return df.withColumn("scaled", scaled).withColumn("u", prep.unit(F.col("scaled"), norm))
