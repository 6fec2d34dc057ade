"""What a loss contributes to a step: how strongly a record's vector pulls the model."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

LOSSES = ("hinge", "logistic")
CLAMP = 700.0


def coefficient(loss: str, margin: Column) -> Column:
    """Minus the derivative of the loss by the margin w.z."""
    if loss == "hinge":
        return F.when(margin < 1, 1.0).otherwise(0.0)
    if loss == "logistic":
        return 1.0 / (1.0 + F.exp(F.greatest(F.lit(-CLAMP), F.least(F.lit(CLAMP), margin))))
    raise ValueError(f"unknown loss {loss}")


def value(loss: str, margin: Column) -> Column:
    if loss == "hinge":
        return F.greatest(F.lit(0.0), 1.0 - margin)
    if loss == "logistic":
        return F.when(margin > 30, F.exp(-margin)).otherwise(F.log(1.0 + F.exp(F.greatest(F.lit(-CLAMP), -margin))))
    raise ValueError(f"unknown loss {loss}")


def array_coefficient(loss: str, margin):
    """The same over numpy arrays."""
    import numpy as np

    return (margin < 1).astype(float) if loss == "hinge" else 1.0 / (1.0 + np.exp(np.clip(margin, -CLAMP, CLAMP)))
