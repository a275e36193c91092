"""Round trips through file formats, and partitioned and bucketed sinks."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame

from rankscope.plans.staging import shared_dir


def round_trip(df: DataFrame, form: str) -> DataFrame:
    """df written as csv, json, orc, parquet or text and read again with its schema given."""
    spark, path = df.sparkSession, f"{shared_dir(df.sparkSession)}/{form}-{uuid.uuid4().hex}"
    if form == "text":
        df.write.text(path)
        return spark.read.text(path)
    df.write.format(form).option("header", True).save(path)
    return spark.read.format(form).schema(df.schema).option("header", True).load(path)


def partitioned(df: DataFrame, by: str, value) -> DataFrame:
    """df laid out by a column and read back for one of its values: only that folder is scanned."""
    spark, path = df.sparkSession, f"{shared_dir(df.sparkSession)}/by-{uuid.uuid4().hex}"
    df.write.partitionBy(by).parquet(path)
    return spark.read.parquet(path).where(f"{by} = {value!r}")


def bucketed(df: DataFrame, by: str, name: str, buckets: int = 8) -> DataFrame:
    """df as a table bucketed and sorted by a column, for joins on it without a shuffle."""
    df.write.mode("overwrite").bucketBy(buckets, by).sortBy(by).saveAsTable(name)
    return df.sparkSession.table(name)
