"""Sensitivity, budget policies, the ledger, and the check that a plan reads published data only."""

from __future__ import annotations

from dataclasses import dataclass
from decimal import ROUND_FLOOR, Decimal

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

QUANTUM = Decimal("0.000000001")
LEDGER = "rec_id string, pub_id string, mechanism string, visit int, eps decimal(18,9)"


def sensitivity(mechanism: str = "data", max_norm: float = 1.0, batch: int = 1, unit: str = "record") -> float:
    """How far one record can move what is released, in the norm that records are scaled by. `unit='node'` protects a
    whole node, so averaging its records gives no discount."""
    if batch < 1 or max_norm < 0:
        raise ValueError("batch is 1 at least and norms are not negative")
    if mechanism == "data":
        return 2 * max_norm
    if mechanism == "gradient":
        return 2 * max_norm / (1 if unit == "node" else batch)
    raise ValueError(f"unknown mechanism {mechanism}")


def floored(eps: float | Decimal) -> Decimal:
    """Budgets are exact decimals, rounded down."""
    return Decimal(str(eps)).quantize(QUANTUM, ROUND_FLOOR)


def split_classes(eps: float, classes: int) -> float:
    """The share of each of c classifiers; two classes are one classifier. Shares are floored."""
    share = floored(Decimal(str(eps)) / (1 if classes == 2 else classes))
    if share <= 0:
        raise ValueError("the share of a classifier is nothing")
    return float(share)


@dataclass(frozen=True)
class BudgetPolicy:
    """How a record's budget is spread over its visits."""

    kind: str
    visits: int

    @staticmethod
    def once() -> BudgetPolicy:
        return BudgetPolicy("once", 1)

    @staticmethod
    def equal(k: int) -> BudgetPolicy:
        return BudgetPolicy("equal", k)

    @staticmethod
    def halving(eps: float, most: int | None = None) -> BudgetPolicy:
        """Each visit takes half of what is left, for as long as a rounded share is more than nothing; `most` stops it
        before that."""
        visits = 0
        while floored(Decimal(str(eps)) / 2 ** (visits + 1)) > 0 and (most is None or visits < most):
            visits += 1
        return BudgetPolicy("halving", visits)

    def shares(self, eps: float) -> list[float]:
        """The budget of each visit; the sum is `eps` at most. A share of nothing is refused."""
        if self.visits < 1:
            raise ValueError("a policy has a visit at least")
        whole = Decimal(str(eps))
        made = [floored(whole / self.visits) if self.kind != "halving" else floored(whole / 2 ** (t + 1)) for t in range(self.visits)]
        if made[-1] <= 0:
            raise ValueError("a visit's share is nothing")
        return [float(s) for s in made]

    def schedule(self, spark: SparkSession, eps: float, batch: int = 1) -> DataFrame:
        """visit, eps_visit, scale of the noise: one row a visit, few enough to broadcast."""
        rows = [(i + 1, share, sensitivity("gradient", batch=batch) / share) for i, share in enumerate(self.shares(eps))]
        return spark.createDataFrame(rows, "visit int, eps_visit double, scale double")


class Ledger:
    """What has been spent, as rows of a plan. For one job; `DurableLedger` keeps what is spent for good."""

    def __init__(self, rows: DataFrame) -> None:
        self.rows = rows

    @staticmethod
    def empty(spark: SparkSession) -> Ledger:
        return Ledger(spark.createDataFrame([], LEDGER))

    def spent(self) -> DataFrame:
        return self.rows.groupBy("rec_id").agg(F.sum("eps").cast("decimal(28,9)").alias("spent"))

    def charge(self, wanted: DataFrame, eps_total: float) -> tuple[Ledger, DataFrame]:
        """The ledger with what could be granted, and the wanted rows that were: those of records whose budget holds
        all they want at once. Worn-out records are refused."""
        asked = wanted.groupBy("rec_id").agg(F.sum("eps").cast("decimal(28,9)").alias("asks"))
        worn = asked.join(self.spent(), "rec_id", "left").where(F.col("asks") + F.coalesce("spent", F.lit(0)) > F.lit(str(floored(eps_total))).cast("decimal(28,9)"))
        granted = wanted.join(worn.select("rec_id"), "rec_id", "left_anti").select("rec_id", "pub_id", "mechanism", "visit", F.col("eps").cast("decimal(18,9)"))
        return Ledger(self.rows.unionByName(granted)), granted

    def total(self) -> DataFrame:
        """The whole table's budget: records are disjoint, so the greatest sum of any record."""
        return self.spent().agg(F.max("spent").alias("eps_total"))


class DurableLedger(Ledger):
    """A ledger in a folder that outlives jobs: each charge is written, under a name of its own, before anything noisy
    exists. A charge of a name that is there already (a job that failed after it and runs again) is what was granted then;
    noise is a function of the same names, so that is no second use. Charges are written one at a time."""

    def __init__(self, spark: SparkSession, path: str) -> None:
        self.spark, self.path = spark, path.rstrip("/")

    @property
    def rows(self) -> DataFrame:
        """All charges, those of no records too."""
        return self.spark.read.schema(LEDGER).option("recursiveFileLookup", True).parquet(self.path) if self._there(self.path) else self.spark.createDataFrame([], LEDGER)

    def _there(self, path: str) -> bool:
        at = self.spark._jvm.org.apache.hadoop.fs.Path(path)
        return at.getFileSystem(self.spark._jsc.hadoopConfiguration()).exists(at)

    def charged(self, name: str) -> bool:
        """Whether a charge of the name is complete."""
        return self._there(f"{self.path}/charge={name}/_SUCCESS")

    def charge(self, wanted: DataFrame, eps_total: float, name: str | None = None) -> tuple[DurableLedger, DataFrame]:
        if not name or not name.replace("-", "").replace("_", "").isalnum():
            raise ValueError("a charge has a name of letters, digits, - and _")
        target = f"{self.path}/charge={name}"
        if not self.charged(name):
            _, granted = super().charge(wanted, eps_total)
            granted.write.mode("overwrite").parquet(target)  # what is there without a mark of success was never used
        return self, self.spark.read.schema(LEDGER).parquet(target)


class NotPublic(ValueError):
    """A plan reads files other than published ones."""


def assert_public_only(df: DataFrame, public_roots: list[str]) -> DataFrame:
    """`df` itself, if all files that it reads lie under the published roots."""
    bad = [f for f in df.inputFiles() if not any(root.rstrip("/") + "/" in f for root in public_roots)]
    if bad or not df.inputFiles():
        raise NotPublic(f"not published: {bad[:3] or 'no files at all'}")
    return df
