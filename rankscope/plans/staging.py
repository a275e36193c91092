"""Small tables between the rounds of an iteration, kept where all executors can read them."""

from __future__ import annotations

import contextlib
import tempfile
import uuid
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession

#: Has Spark drop the shuffle files of an execution when it ends.
CLEANED = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def shared_dir(spark: SparkSession) -> str:
    """The folder that all executors share: spark.checkpoint.dir. Where it is unset a local session gets a folder of its own; a cluster is an error."""
    held = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not held:
        if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="rankscope-"))
        held = spark.sparkContext.getCheckpointDir()
    return held


@contextlib.contextmanager
def cleaned(spark: SparkSession) -> Iterator[None]:
    """What runs inside leaves no shuffle files behind; the session's own setting is put back."""
    was = spark.conf.get(CLEANED, None)
    spark.conf.set(CLEANED, "true")
    try:
        yield
    finally:
        if was is None:
            spark.conf.unset(CLEANED)
        else:
            spark.conf.set(CLEANED, was)


def staged(df: DataFrame, name: str) -> DataFrame:
    """df written to the shared folder and read again; cuts the lineage and survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    with cleaned(spark):
        df.write.option("compression", "zstd").parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._staged_path = path
    return out


def discard(*frames: DataFrame) -> None:
    """Deletes the files of staged tables that nothing will read again."""
    for f in frames:
        path = getattr(f, "_staged_path", None)
        if path:
            spark = f.sparkSession
            place = spark._jvm.org.apache.hadoop.fs.Path(path)
            place.getFileSystem(spark._jsc.hadoopConfiguration()).delete(place, True)
