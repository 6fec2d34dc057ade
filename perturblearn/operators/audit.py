"""Empirical checks of privacy and noise."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from perturblearn.functions import keyed
from perturblearn.functions import vectors as V


def output_bins(spark: SparkSession, values: tuple[float, float], scale: float, draws: int | DataFrame, width: float, bins: int, secret: str = "audit") -> DataFrame:
    """bin, n_first, n_second: histograms of one noisy coordinate for two neighbouring inputs. `draws`: how many, or the
    records (column id) whose keys draw."""
    keys = spark.range(draws) if isinstance(draws, int) else draws
    sides = []
    for name, value in zip(("n_first", "n_second"), values, strict=True):
        noisy = F.lit(value) + keyed.laplace_of(keyed.uniform(secret, name, F.col("id"))) * F.lit(scale)
        bin_ = F.greatest(F.lit(0), F.least(F.lit(bins + 1), F.width_bucket(noisy, F.lit(-width), F.lit(width), F.lit(bins))))
        sides.append(keys.select(bin_.cast("long").alias("bin")).groupBy("bin").agg(F.count("*").alias(name)))
    return sides[0].join(sides[1], "bin", "full_outer").select("bin", F.coalesce("n_first", F.lit(0)).alias("n_first"), F.coalesce("n_second", F.lit(0)).alias("n_second"))


def privacy_loss(spark: SparkSession, values: tuple[float, float], scale: float, draws: int = 200_000, width: float = 8.0, bins: int = 32, least: int = 200) -> DataFrame:
    """loss: the greatest logarithm of a ratio of bin counts, over bins that both inputs fill enough."""
    full = output_bins(spark, values, scale, draws, width, bins).where(f"n_first >= {least} and n_second >= {least}")
    return full.agg(F.max(F.abs(F.log(F.col("n_first") / F.col("n_second")))).alias("loss"))


def noise_ratio(raw: DataFrame, noisy: DataFrame, vec: str = "z", noisy_vec: str = "z_noisy", on=("rec_id",)) -> DataFrame:
    """raw_norm, noise_norm: mean sizes of records and of what was added to them."""
    both = raw.select(*on, vec).join(noisy.select(*on, noisy_vec), list(on))
    return both.agg(F.avg(V.norm(F.col(vec), "l1")).alias("raw_norm"), F.avg(V.norm(F.zip_with(noisy_vec, vec, lambda a, b: a - b), "l1")).alias("noise_norm"))
