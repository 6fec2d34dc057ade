"""Accuracy, objective, angles, curves and data-set cards."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from perturblearn.functions import vectors as V
from perturblearn.operators.losses import value


def linear_score(w: Column, x: Column) -> Column:
    return V.dot(w, x)


def predict(models: DataFrame, test: DataFrame, by: Sequence[str] = (), classes: Sequence | None = None, vec: str = "u") -> DataFrame:
    """`by`, rec_id, label, predicted. Models (by, class, w) are few and broadcast; test rows stay where they are.

    Two classes: one model, class 1 where its score is positive. More: the class of the greatest score, ties to the
    first class.
    """
    scored = test.select("rec_id", "label", vec).crossJoin(F.broadcast(models.select(*by, "class", "w"))).withColumn("s", linear_score(F.col("w"), F.col(vec)))
    if classes is None or len(classes) == 2:
        negative, positive = (classes or (-1, 1))[0], (classes or (-1, 1))[1]
        return scored.select(*by, "rec_id", "label", F.when(F.col("s") > 0, F.lit(positive)).otherwise(F.lit(negative)).alias("predicted"))
    best = scored.groupBy(*by, "rec_id", "label").agg(F.max_by("class", F.struct("s", (-F.col("class")).alias("c"))).alias("best"))
    return best.select(*by, "rec_id", "label", F.element_at(F.array(*[F.lit(c) for c in classes]), (F.col("best") + 1).cast("int")).alias("predicted"))


def accuracy(models: DataFrame, test: DataFrame, by: Sequence[str] = (), classes: Sequence | None = None, vec: str = "u") -> DataFrame:
    """`by`, n_test, accuracy: the share of right predictions on the disjoint test part. Rows without label are left out."""
    found = predict(models, test.where(F.col("label").isNotNull()), by, classes, vec)
    return found.groupBy(*by).agg(F.count("*").alias("n_test"), F.round(F.avg((F.col("label") == F.col("predicted")).cast("double")), 6).alias("accuracy"))


def majority(train: DataFrame, test: DataFrame, label: str = "label") -> DataFrame:
    """n_test, accuracy of always saying the training part's commonest class (ties: the least)."""
    top = train.where(F.col(label).isNotNull()).groupBy(label).count().orderBy(F.desc("count"), label).limit(1).select(F.col(label).alias("top"))
    return test.where(F.col(label).isNotNull()).crossJoin(F.broadcast(top)).agg(F.count("*").alias("n_test"), F.round(F.avg((F.col(label) == F.col("top")).cast("double")), 6).alias("accuracy"))


def objective(w: Column, df: DataFrame, loss: str, lam: float, vec: str = "z") -> DataFrame:
    """Mean loss plus regularizer."""
    return df.agg((F.avg(value(loss, V.dot(w, F.col(vec)))) + F.lit(lam / 2) * F.max(V.dot(w, w))).alias("objective"))


def over_runs(results: DataFrame, by: Sequence[str]) -> DataFrame:
    """Mean, deviation and half of the 95 % interval of accuracy over independent runs; updates are those of the mean run."""
    sd = F.coalesce(F.stddev_samp("accuracy"), F.lit(0.0))
    return results.groupBy(*by).agg(F.count("*").alias("runs"), F.round(F.avg("updates")).cast("long").alias("updates"), F.round(F.avg("accuracy"), 4).alias("mean_accuracy"), F.round(sd, 4).alias("sd"), F.round(1.96 * sd / F.sqrt(F.count("*")), 4).alias("half_width"))


def card(df: DataFrame, label: str = "label", vec: str = "x") -> DataFrame:
    """label, n_train, n_test, d: sizes by class."""
    test = F.col("is_test")
    return df.groupBy(F.col(label).cast("string").alias("label")).agg(F.sum((~test).cast("long")).alias("n_train"), F.sum(test.cast("long")).alias("n_test"), F.max(F.size(vec)).cast("long").alias("d"))
