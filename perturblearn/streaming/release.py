"""Streams: publishing as records arrive, budgets kept per record, learners fed by endless samples, windowed counts."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from perturblearn.functions import keyed
from perturblearn.operators import noise, publish, sgd
from perturblearn.functions.tables import new_path


def publish_stream(records: DataFrame, path: str, checkpoint: str, eps: float, pub_id: str, secret: str, watermark: str | None = None, **options):
    """Starts a query that releases each record once, whatever is replayed: noise is a function of the key, duplicates
    within the watermark are dropped, and a batch writes its own folder, so a batch that runs again overwrites itself."""
    rows = records.withWatermark("ts", watermark).dropDuplicatesWithinWatermark(["rec_id"]) if watermark else records

    def write(batch: DataFrame, number: int) -> None:
        publish.release(batch, eps, pub_id, secret, **options).write.mode("overwrite").parquet(f"{path}/batch={number}")

    return rows.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


class BudgetProcessor(StatefulProcessor):
    """Grants uses of a record until its budget is spent; the spent amount, in billionths, is the state."""

    def __init__(self, eps: float) -> None:
        self.whole = int(round(eps * 10**9))

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.spent = handle.getValueState("spent", "nano bigint")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timers) -> Iterator[pd.DataFrame]:
        spent = self.spent.get()[0] if self.spent.exists() else 0
        out = []
        for part in rows:
            for row in part.sort_values(["seq"]).itertuples():
                fits = spent + row.nano <= self.whole
                spent += row.nano if fits else 0
                out.append((key[0], row.seq, row.nano, fits))
        self.spent.update((spent,))
        yield pd.DataFrame(out, columns=["rec_id", "seq", "nano", "granted"])

    def close(self) -> None:
        pass


GRANTS = "rec_id string, seq bigint, nano bigint, granted boolean"


def budget_stream(uses: DataFrame, eps: float) -> DataFrame:
    """rec_id, seq, nano, granted for a stream of uses (rec_id, seq, nano: billionths of a budget)."""
    return uses.groupBy("rec_id").transformWithStateInPandas(BudgetProcessor(eps), GRANTS, "append", "none")


class UnlimitedLearner:
    """Gradient perturbation on samples that are never used twice: each batch goes on from the model before.

    A batch is walked whole, in order of its keys, as one stream of Arrow batches; d numbers come back from it. Noise is
    a function of the sample's key, so a batch that runs again gives the same model.
    """

    def __init__(self, d: int, eps: float, loss: str = "hinge", lam: float = sgd.LAMBDA, secret: str = "unlimited") -> None:
        self.w, self.t, self.d, self.eps, self.loss, self.lam, self.secret = [0.0] * d, 0, d, eps, loss, lam, secret

    def __call__(self, batch: DataFrame, number: int) -> None:
        drawn = noise.laplace_vector(self.d, 2 / self.eps, self.secret, F.col("rec_id"))
        rows = batch.select(F.lpad("rec_id", 20, "0").alias("ord"), F.array("z").alias("b"), drawn.alias("n"))
        model = sgd.walk(rows, self.d, self.loss, self.lam, vec="b", noise="n", start=(self.t, self.w)).first()
        self.t, self.w = model.t, list(model.w)


def gaussian_stream(spark: SparkSession, rows_per_second: int = 2000, given: DataFrame | None = None) -> DataFrame:
    """Endless samples of the two-class law by hashed normals, for the records of a stream (`given`: value, label 1.0 or
    -1.0) or of a rate source: rec_id, label, z of unit length."""
    from perturblearn.functions import vectors as V
    from perturblearn.operators import prep
    from perturblearn.sources.standins import MEANS

    y = F.when(F.col("value") % 2 == 0, -1.0).otherwise(1.0) if given is None else F.col("label")
    draw = lambda j: keyed.normal_of(keyed.uniform("stream", F.col("value"), j, "u"), keyed.uniform("stream", F.col("value"), j, "v"))
    x = [F.when(y < 0, MEANS[-1][j]).otherwise(MEANS[1][j]) + draw(j) for j in range(2)]
    rows = spark.readStream.format("rate").option("rowsPerSecond", rows_per_second).load() if given is None else given
    return rows.select(F.col("value").cast("string").alias("rec_id"), y.alias("label"), prep.signed(prep.unit(V.vector(*x)), y).alias("z"))


def window_counts(events: DataFrame, secret: str, eps: float, size: str = "1 hour", late: str = "2 hours") -> DataFrame:
    """start_us, noisy_count of a tumbling window; rows later than the watermark are left out."""
    counts = events.withWatermark("ts", late).groupBy(F.window("ts", size).alias("w")).agg(F.count("*").alias("n"))
    start = F.unix_micros("w.start")
    return counts.select(start.alias("start_us"), (F.col("n") + keyed.laplace_of(keyed.uniform(secret, "window", start)) / eps).alias("noisy_count"))


def run_to_table(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Runs a stream over what is there and returns its rows; sink and checkpoint are in the shared folder. In `complete`
    mode each batch replaces the rows of the one before."""
    spark = stream.sparkSession
    base = new_path(spark, "streams", "run")
    if mode == "append":
        started = stream.writeStream.format("parquet").option("path", f"{base}/out").option("checkpointLocation", f"{base}/check").trigger(availableNow=True).outputMode("append").start()
        started.awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{base}/out")
    last: list[int] = []

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{base}/out/batch={number}")
        last.append(number)

    stream.writeStream.foreachBatch(write).option("checkpointLocation", f"{base}/check").trigger(availableNow=True).outputMode(mode).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{base}/out/batch={last[-1]}") if last else spark.createDataFrame([], stream.schema)
