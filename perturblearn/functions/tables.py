"""Tables in the folder that all executors share."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def drop_at_exit(spark: SparkSession, path: str) -> None:
    """Has the file system remove a path when this application ends."""
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark._jsc.hadoopConfiguration()).deleteOnExit(at)


def shared_dir(spark: SparkSession) -> str:
    """The folder in spark.checkpoint.dir; where none is set, one of this machine, for local sessions only."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        current = spark.sparkContext._jsc.sc().getCheckpointDir()
        if current.isDefined():
            return current.get()
        if not spark.sparkContext.master.split("[")[0] == "local":
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        found = f"file://{tempfile.mkdtemp(prefix='checkpoints-')}"
        spark.sparkContext.setCheckpointDir(found)
        drop_at_exit(spark, found)
    return found


def new_path(spark: SparkSession, kind: str, name: str) -> str:
    """A path of its own in the shared folder, which goes when the application ends."""
    path = f"{shared_dir(spark).rstrip('/')}/{kind}/{name}-{uuid.uuid4().hex}"
    drop_at_exit(spark, path)
    return path


def materialize(df: DataFrame, name: str) -> DataFrame:
    """Writes and reads back: lineage ends here, and lost executors take nothing with them."""
    path = new_path(df.sparkSession, "tables", name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
