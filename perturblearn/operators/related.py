"""Approaches the methods are set against: noisy end results, noisy objectives, noisy queries."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from perturblearn.functions import keyed
from perturblearn.functions import vectors as V
from perturblearn.operators import noise, sgd


def l2_noise(spark: SparkSession, d: int, scale: float, *key: str) -> list[float]:
    return list(spark.range(1).select(noise.norm_ball(V.literal([0.0] * d), scale, *key, norm="l2").alias("n")).first().n)


def output_perturb(df: DataFrame, d: int, eps: float, secret: str, loss: str = "hinge", lam: float = 0.01, iters: int = 10, eta: float = 1.0, vec: str = "z") -> list[float]:
    """A fitted model plus one noise vector of sensitivity 2 / (n lam), for records of length up to 1. Private at the
    end only: whoever fits sees the records."""
    w = sgd.gradient_descent(df, d, loss, iters, lam, eta, vec)
    return [a + b for a, b in zip(w, l2_noise(df.sparkSession, d, 2 / (df.count() * lam * eps), secret, "output"), strict=True)]


def objective_perturb(df: DataFrame, d: int, eps: float, secret: str, lam: float = 0.01, iters: int = 10, eta: float = 1.0, vec: str = "z") -> list[float]:
    """Logistic fit of an objective with a secret random linear term of density exp(-eps |b| / 2)."""
    return sgd.gradient_descent(df, d, "logistic", iters, lam, eta, vec, tilt=l2_noise(df.sparkSession, d, 2 / eps, secret, "objective"))


def noisy_count(df: DataFrame, by: Sequence[str], eps: float, secret: str) -> DataFrame:
    """Counts by group, sensitivity 1. Groups are to be public: which exist is told."""
    counts = df.groupBy(*by).agg(F.count("*").alias("n"))
    drawn = keyed.laplace_of(keyed.uniform(secret, "count", *[F.coalesce(F.col(b).cast("string"), F.lit("")) for b in by])) / F.lit(eps)
    return counts.select(*by, (F.col("n") + drawn).alias("noisy_count"))


def noisy_sum(df: DataFrame, by: Sequence[str], column: str, bound: float, eps: float, secret: str) -> DataFrame:
    """Sums of values clipped to [-bound, bound], sensitivity `bound` for adding or removing a row."""
    sums = df.groupBy(*by).agg(F.sum(F.greatest(F.lit(-bound), F.least(F.lit(bound), F.col(column)))).alias("s"))
    drawn = keyed.laplace_of(keyed.uniform(secret, "sum", *[F.coalesce(F.col(b).cast("string"), F.lit("")) for b in by])) * F.lit(bound / eps)
    return sums.select(*by, (F.col("s") + drawn).alias("noisy_sum"))


def sample_aggregate(df: DataFrame, column: str, low: float, high: float, blocks: int, eps: float, secret: str, rec_id: str = "rec_id") -> DataFrame:
    """The mean over disjoint blocks of clipped block means, plus noise of (high - low) / (blocks eps): a record is in
    one block only."""
    block = F.pmod(keyed.hash52("sample", F.col(rec_id)), F.lit(blocks)).alias("block")
    means = df.groupBy(block).agg(F.least(F.lit(high), F.greatest(F.lit(low), F.avg(column))).alias("m"))
    drawn = keyed.laplace_of(keyed.uniform(secret, "aggregate")) * F.lit((high - low) / (blocks * eps))
    return means.agg((F.avg("m") + drawn).alias("private_mean"), F.count("*").alias("blocks"))
