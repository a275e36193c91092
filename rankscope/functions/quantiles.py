"""Exact quantiles of large columns: the value at rank ceil(i * n / parts), whatever the number of rows.

A sketch says where about each of them lies; one more pass counts the values near by, and how many
rows lie between, so that what is grouped is a small share of the distinct values. Where the sketch
is too far off all values are counted.
"""

from __future__ import annotations

from pyspark import cloudpickle
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

import rankscope

# Kernels travel with the task, so executors need no copy of this package.
cloudpickle.register_pickle_by_value(rankscope)

COUNTED = "attr string, cell int, v double, n long"


def exact_quantiles(df: DataFrame, attrs: list[str], parts: int, inner: bool = False, accuracy: int = 100_000) -> dict[str, list[float]]:
    """By attribute the values at ranks ceil(i * n / parts) of those that are neither null nor NaN, the first one for i = 0; inner leaves out both ends."""
    if not attrs:
        return {}
    at = list(range(1, parts) if inner else range(parts + 1))
    values = df.select(*[F.nullif(F.col(a).cast("double"), F.lit(float("nan"))).alias(a) for a in attrs])
    off = 4 / accuracy  # twice what the sketch may be off, on both sides
    ends = [p for i in at for p in (max(i / parts - off, 0.0), min(i / parts + off, 1.0))]
    found = values.agg(*[f.alias(f"{p}{a}") for a in attrs for p, f in (("n_", F.count(a)), ("q_", F.percentile_approx(a, ends, accuracy)))]).first()
    ranks = {a: [max(1, -(-i * found[f"n_{a}"] // parts)) for i in at] for a in attrs if found[f"n_{a}"]}
    near = {a: joined(sorted(zip(found[f"q_{a}"][::2], found[f"q_{a}"][1::2], strict=True))) for a in ranks}
    out = at_ranks(values, near, ranks)
    lost = {a: [(float("-inf"), float("inf"))] for a, rs in ranks.items() if any(r not in out.get(a, {}) for r in rs)}
    if lost:
        out |= at_ranks(values, lost, ranks)
    return {a: [out[a][r] for r in ranks[a]] if a in ranks else [] for a in attrs}


def joined(spans: list[tuple[float, float]]) -> list[tuple[float, float]]:
    """Spans in their order, those that touch made one."""
    out = spans[:1]
    for lo, hi in spans[1:]:
        out = [*out[:-1], (out[-1][0], max(out[-1][1], hi))] if lo <= out[-1][1] else [*out, (lo, hi)]
    return out


def at_ranks(values: DataFrame, near: dict[str, list[tuple[float, float]]], ranks: dict[str, list[int]]) -> dict[str, dict[int, float]]:
    """By attribute and rank the value there, for ranks that fall within the spans of near."""
    if not near:
        return {}
    attrs = list(near)

    def count(batches):
        import numpy as np
        import pyarrow as pa

        def table(attr, cells, vs, ns):
            return pa.RecordBatch.from_arrays([pa.array([attr] * len(cells)), pa.array(cells, pa.int32()), pa.array(vs, pa.float64(), from_pandas=True), pa.array(ns, pa.int64())], names=["attr", "cell", "v", "n"])

        between = {a: np.zeros(2 * len(near[a]) + 1, np.int64) for a in attrs}
        for b in batches:
            for i, a in enumerate(attrs):
                v = b.column(i).drop_null().to_numpy(zero_copy_only=False) + 0.0  # no negative zero
                lows, highs = (np.array(x) for x in zip(*near[a], strict=True))
                # span k takes odd cell 2k + 1, what lies before it the even one
                k = np.searchsorted(lows, v, "right")
                inside = (k > 0) & (v <= highs[np.maximum(k - 1, 0)])
                cell = np.where(inside, 2 * k - 1, 2 * k)
                between[a] += np.bincount(cell[~inside], minlength=len(between[a]))
                own, n = np.unique(v[inside], return_counts=True)
                if len(own):
                    yield table(a, 2 * np.searchsorted(lows, own, "right") - 1, own, n)
        for a in attrs:
            yield table(a, np.arange(len(between[a])), np.full(len(between[a]), np.nan), between[a])

    rows = values.select(*attrs).mapInArrow(count, COUNTED).where("n > 0").groupBy("attr", "cell", "v").agg(F.sum("n").alias("n"))
    upto = rows.withColumn("upto", F.sum("n").over(Window.partitionBy("attr").orderBy("cell", "v")))
    wanted = [(a, r) for a in attrs for r in sorted(set(ranks[a]))]
    asked = values.sparkSession.createDataFrame(wanted, "attr string, rank long")  # a row a quantile
    hit = upto.where("v is not null").join(F.broadcast(asked), "attr").where((F.col("rank") <= F.col("upto")) & (F.col("rank") > F.col("upto") - F.col("n"))).select("attr", "rank", "v").collect()
    out: dict[str, dict[int, float]] = {}
    for r in hit:
        out.setdefault(r.attr, {})[r["rank"]] = r.v
    return out
