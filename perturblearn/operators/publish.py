"""Data perturbation: one noisy copy of each record's vector, free to use from then on."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from perturblearn.functions import keyed
from perturblearn.operators import noise, prep
from perturblearn.operators.privacy import DurableLedger, floored, sensitivity, split_classes

SINKS = ("central", "local")


def release(df: DataFrame, eps: float, pub_id: str, secret: str | None = None, classes: Sequence = (-1, 1), norm: str = "l1", view: str = "product", scaled: str = "x", grid: float | None = None, secret_file: str | None = None, unit: str = "record", per_node: int = 1) -> DataFrame:
    """pub_id, class, rec_id, eps, norm, y (only in the `features` view) and z_noisy for each record and classifier.

    `df` has rec_id, label and the feature vector `scaled`, which is brought to unit length here. A narrow plan: no
    shuffle, any number of records. `view='features'` gives x + N beside y, which has the same law as y(yx + N).
    `unit='node'` protects all of a node's records together, `per_node` at most, with as many times the noise.

    A record without id stops the job: two such records would share their noise. Records without label are left out, an
    unknown label stops the job, and null features are to be filled or left out before (`prep.filled`, `prep.usable`).
    The secret is a text, which shows in plans, or a file that each worker reads (only for the l1 norm).
    """
    if (secret is None) == (secret_file is None):
        raise ValueError("a release has a secret or a secret file")
    if unit not in ("record", "node") or per_node < 1 or (unit == "record" and per_node != 1):
        raise ValueError("the unit is a record, or a node with a stated number of records")
    share = split_classes(eps, len(classes))
    rows = prep.one_vs_rest(df, classes).withColumn("__u", prep.unit(F.col(scaled), norm))
    rows = rows.withColumn("rec_id", F.coalesce(F.col("rec_id").cast("string"), F.raise_error(F.lit("a record without id cannot be published")).cast("string")))
    base = F.col("__u") if view == "features" else prep.signed(F.col("__u"), F.col("y"))
    scale = sensitivity("data") * per_node / share
    told = ["y"] if view == "features" else []
    if secret_file is not None:
        if norm != "l1":
            raise ValueError("a secret file gives noise for the l1 norm")
        plain = rows.select(F.lit(pub_id).alias("pub_id"), "class", "rec_id", F.lit(share).alias("eps"), F.lit(norm).alias("norm"), *told, base.alias("z_noisy"))
        made = noise.from_secret_file(plain, "z_noisy", scale, secret_file, ["class", "rec_id"], pub_id)
        return made.withColumn("z_noisy", noise.rounded(F.col("z_noisy"), grid)) if grid else made
    key = (secret, pub_id, F.col("class"), F.col("rec_id"))
    noisy = noise.laplace(base, scale, *key) if norm == "l1" else noise.norm_ball(base, scale, *key, norm=norm)
    noisy = noise.rounded(noisy, grid) if grid else noisy
    return rows.select(F.lit(pub_id).alias("pub_id"), "class", "rec_id", F.lit(share).alias("eps"), F.lit(norm).alias("norm"), *told, noisy.alias("z_noisy"))


def charges(df: DataFrame, eps: float, pub_id: str) -> DataFrame:
    """What a release costs each record, as ledger rows; shares of classifiers add up to `eps` at most."""
    return df.where("rec_id is not null").select(F.col("rec_id").cast("string").alias("rec_id"), F.lit(pub_id).alias("pub_id"), F.lit("data").alias("mechanism"), F.lit(1).alias("visit"), F.lit(f"{floored(eps):.9f}").cast("decimal(18,9)").alias("eps"))


def publish(df: DataFrame, path: str, eps: float, pub_id: str, secret: str | None = None, ledger: DurableLedger | None = None, eps_total: float | None = None, sink: str = "central", buckets: int = 16, **options) -> DataFrame:
    """Writes a release once, by release and class, and reads it back; a release of that name must not exist. What
    learners read is the files, so nothing can draw noise again.

    With a ledger each record is charged first, out of `eps_total`, and only those whose budget holds are released: a
    second release of spent records is empty. `sink='local'` also parts the files by owners (`node_id` of `df`, or the
    record itself) in `buckets` folders, so that rows can stay with their owners; rows, and so privacy, are the same.
    """
    if sink not in SINKS:
        raise ValueError(f"unknown sink {sink}")
    spark = df.sparkSession
    if ledger is not None:
        _, granted = ledger.charge(charges(df, eps, pub_id), eps if eps_total is None else eps_total, pub_id)
        df = df.join(granted.select(F.col("rec_id").alias("__granted")), F.col("rec_id").cast("string") == F.col("__granted"), "left_semi")
    made = release(df, eps, pub_id, secret, **options)
    folders = ["class"]
    if sink == "local":
        if "node_id" in df.columns:
            made = made.join(df.select(F.col("rec_id").cast("string").alias("rec_id"), F.col("node_id").cast("string").alias("__owner")), "rec_id")
        else:
            made = made.withColumn("__owner", F.col("rec_id"))
        made = made.withColumn("owner_bucket", F.pmod(keyed.hash52("owner", F.col("__owner")), F.lit(buckets)).cast("int")).drop("__owner")
        folders.append("owner_bucket")
    target = f"{path.rstrip('/')}/pub_id={pub_id}"
    made.drop("pub_id").write.mode("errorifexists").partitionBy(*folders).parquet(target)
    return spark.read.schema(made.schema).option("basePath", path).parquet(target)
