"""Best-N lists that grow with a stream.

Lists of parts of a stream merge exactly: what is in the list of the whole is in the list of
its part. Scores must not depend on the extremes of what has come so far; where they do, fix
the extremes or build anew.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame

from rankscope.operators.buckets import Domain, positions
from rankscope.operators.top import top_n
from rankscope.plans.staging import shared_dir


def merge_lists(old: DataFrame, new: DataFrame, n: int) -> DataFrame:
    """The lists of both together."""
    return top_n(old.drop("rk").unionByName(new.drop("rk")), ["attr", "pos"], n)


def stream_lists(scored: DataFrame, domains: list[Domain], n: int, refreshed: Callable[[DataFrame, int], None] | None = None, base: str | None = None) -> DataFrame:
    """Bucket lists of a scored stream after all that is there; refreshed sees them after each batch.

    A batch reads the version of the batch before and writes its own, so a batch that is run again
    gives the same, and a stream started again with the same base goes on where it was.
    """
    spark = scored.sparkSession
    base = base or f"{shared_dir(spark)}/grid-{uuid.uuid4().hex}"
    form = "attr string, pos int, item_id long, score double, rk int"
    hadoop = spark._jvm.org.apache.hadoop.fs
    folder = hadoop.Path(base)
    files = folder.getFileSystem(spark._jsc.hadoopConfiguration())

    def versions() -> list[int]:
        if not files.exists(folder):
            return []
        names = [x.getPath().getName() for x in files.listStatus(folder)]
        return sorted(int(x[1:]) for x in names if x[:1] == "v" and files.exists(hadoop.Path(f"{base}/{x}/_SUCCESS")))

    def version(epochs: list[int]) -> DataFrame:
        return spark.read.schema(form).parquet(f"{base}/v{epochs[-1]}") if epochs else spark.createDataFrame([], form)

    def merged(batch: DataFrame, epoch: int) -> None:
        own = top_n(positions(batch, domains), ["attr", "pos"], n).select("attr", "pos", "item_id", "score", "rk")
        held = version([v for v in versions() if v < epoch])
        path = f"{base}/v{epoch}"
        merge_lists(held, own, n).select("attr", "pos", "item_id", "score", "rk").write.mode("overwrite").parquet(path)
        if refreshed:
            refreshed(spark.read.schema(form).parquet(path), epoch)

    scored.writeStream.trigger(availableNow=True).option("checkpointLocation", f"{base}/state").foreachBatch(merged).start().awaitTermination()
    return version(versions())
