"""The SQL surface: functions, table functions and aggregates registered by name."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql.functions import pandas_udf, udtf

from perturblearn.operators.privacy import BudgetPolicy


def linear_score() -> object:
    """dot(w, x) over Arrow batches."""

    @pandas_udf("double")
    def score(w: pd.Series, x: pd.Series) -> pd.Series:
        return pd.Series([float(np.dot(a, b)) for a, b in zip(w, x, strict=True)])

    return score


@udtf(returnType="visit int, eps_visit double, scale double")
class BudgetSchedule:
    """Rows of a policy: dp_budget('equal', 5, 50.0)."""

    def eval(self, kind: str, visits: int, eps: float) -> Iterator[tuple]:
        for i, share in enumerate(BudgetPolicy(kind, visits).shares(eps)):
            yield i + 1, share, 2.0 / share


@udtf(returnType="draw bigint, value double")
class NoiseDraws:
    """Seeded Laplace draws: dp_noise(seed, count, scale)."""

    def eval(self, seed: int, count: int, scale: float) -> Iterator[tuple]:
        for i, v in enumerate(np.random.default_rng(seed).laplace(0, scale, count)):
            yield i, float(v)


def register(spark: SparkSession) -> None:
    """linear_score, dp_budget, dp_noise, and dp_publish(z, scale, secret, pub_id, rec_id) as a plain SQL function."""
    spark.udf.register("linear_score", linear_score())
    spark.udtf.register("dp_budget", BudgetSchedule)
    spark.udtf.register("dp_noise", NoiseDraws)
    part = lambda p: f"coalesce(length({p}) || ':' || {p}, '-')"
    digest = f"sha2(concat_ws('|', {part('secret')}, {part('pub_id')}, '1:1', {part('rec_id')}, {part('CAST((i - 1) DIV 4 AS STRING)')}), 256)"
    uniform = f"(conv(substring({digest}, ((i - 1) % 4) * 13 + 1, 13), 16, 10) + 0.5D) / 4503599627370496D"
    spark.sql(f"""CREATE OR REPLACE TEMPORARY FUNCTION dp_publish(z ARRAY<DOUBLE>, scale DOUBLE, secret STRING, pub_id STRING, rec_id STRING) RETURNS ARRAY<DOUBLE>
        RETURN zip_with(z, transform(sequence(1, size(z)), i -> {uniform}), (x, u) -> x - signum(u - 0.5D) * ln(1 - 2 * abs(u - 0.5D)) * scale)""")
