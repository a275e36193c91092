"""User-facing functions: black-box rankers, best-N as an aggregate, spans and predicates as table functions, SQL functions."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark import cloudpickle
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql.functions import pandas_udf, udtf

import rankscope

# Functions travel with the task, so executors need no copy of this package.
cloudpickle.register_pickle_by_value(rankscope)


def black_box(fn) -> Column:
    """A ranker that only Python can say, given whole columns at a time."""
    return pandas_udf(fn, "double")


def top_n_items(n: int):
    """The ids of the n best rows as a grouped aggregate of (id, score); the window way gives the same without Python."""

    def best(ids: pd.Series, scores: pd.Series) -> list[int]:
        order = sorted(zip(-scores, ids, strict=True))[:n]
        return [int(i) for _, i in order]

    return pandas_udf(best, "array<long>")


@udtf(returnType="lo: int, hi: int, width: int")
class EnumerateIntervals:
    """All spans of m positions."""

    def eval(self, m: int):
        for lo in range(m):
            for hi in range(lo, m):
                yield lo, hi, hi - lo + 1


@udtf(returnType="attr: string, lo: int, hi: int")
class ExplainCluster:
    """The predicates of a cluster_id."""

    def eval(self, cluster_id: str):
        for part in cluster_id.split("&"):
            attr, ends = part.split("#")
            lo, hi = ends.split("-")
            yield attr, int(lo), int(hi)


def partial_top(df: DataFrame, n: int, keys: list[str]) -> DataFrame:
    """The rows of each partition that can be among the n best of their group, by a bounded heap a group; for N over what window limits take.

    Ties at the last rank are kept.
    """

    def cut(batches: Iterator):
        import pyarrow as pa

        held = None
        for b in batches:
            pdf = pa.Table.from_batches([b]).to_pandas()
            held = pdf if held is None else pd.concat([held, pdf])
            held = held[held.groupby(keys)["score"].rank(method="min", ascending=False) <= n]
        if held is not None:
            yield from pa.Table.from_pandas(held, preserve_index=False).to_batches()

    return df.mapInArrow(cut, df.schema)


def register_sql(spark: SparkSession) -> None:
    """SQL functions over arrays of scores; no Python runs in them."""
    spark.sql("create or replace temporary function first_sum(s array<double>, n int) returns double return aggregate(slice(s, 1, n), 0D, (a, x) -> a + x)")
    spark.sql("create or replace temporary function score_mass(own array<double>, joint array<double>, n int) returns double return case when aggregate(slice(joint, 1, n), 0D, (a, x) -> a + x) = 0 then 1D else aggregate(slice(own, 1, n), 0D, (a, x) -> a + x) / aggregate(slice(joint, 1, n), 0D, (a, x) -> a + x) end")
    gain = "coalesce(try_element_at({0}, r), 0D) / greatest(1D, log2(r))"
    step = f"named_struct('a', x.a + {gain.format('own')}, 'b', x.b + {gain.format('joint')}, 's', x.s + if(x.b + {gain.format('joint')} = 0, 1D, (x.a + {gain.format('own')}) / (x.b + {gain.format('joint')})))"
    whole = f"aggregate(sequence(1, least(n, size(joint))), named_struct('a', 0D, 'b', 0D, 's', 0D), (x, r) -> {step}, x -> x.s / least(n, size(joint)))"
    spark.sql(f"create or replace temporary function ndcg_mean(own array<double>, joint array<double>, n int) returns double return if(least(n, size(joint)) <= 0, 1D, {whole})")
    spark.udtf.register("enumerate_intervals", EnumerateIntervals)
    spark.udtf.register("explain_cluster", ExplainCluster)
