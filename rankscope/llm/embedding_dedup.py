"""Near-duplicate vectors by an epsilon grid order join.

Unit vectors are projected on the leading principal dimensions, which keeps or shortens
distances. Cells of width epsilon on these dimensions, compared one after the other, give the
grid order. The ordered vectors are cut into blocks; blocks meet where their cells on the first
two dimensions are equal or neighbours and their boxes on all projected dimensions are not farther
apart than epsilon, which is decided on the boxes before any vector moves. A task joins two blocks
by halving their sequences, skips halves that are provably distant, and computes cosines in double
precision at the bottom. It returns link counts and the links that join something, never the pairs.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rankscope.llm.common import Forest, components, discard, staged

COSINE = 0.98
DIMENSIONS, GRID = 12, 8  # projected ones, and those whose cells order the vectors
#: Vectors of a block; a task holds two. A vector moves once for each block near its own, so larger blocks move less.
BLOCK = 1536
BOTTOM = 64


def usable(values: list | None) -> np.ndarray | None:
    """The vector in double precision; None if it is null, zero or holds null or non-finite components."""
    if not values or None in values:
        return None
    x = np.array(values, np.float64)
    return x if np.isfinite(x).all() and x.any() else None


def named_kernel(batches: Iterator):
    """vec_id, embedding, label -> vec_id, label, size, h1, h2, vector; size null where the vector links with nothing."""
    import pyarrow as pa

    for batch in batches:
        size, names, data = [], [], []
        for values, label in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
            x = usable(values) if label is not None else None
            size.append(None if x is None else len(x))
            data.append(None if x is None else (x + 0.0).tobytes())
            names.append(xxhash.xxh3_128_digest(data[-1] or b""))
        pair = np.frombuffer(b"".join(names), np.int64).reshape(-1, 2)
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array(size, pa.int64()), pa.array(np.ascontiguousarray(pair[:, 0])), pa.array(np.ascontiguousarray(pair[:, 1])), pa.array(data, pa.binary())], ["vec_id", "label", "size", "h1", "h2", "vector"])


def unit(data: list[bytes]) -> np.ndarray:
    x = np.frombuffer(b"".join(data), np.float64).reshape(len(data), -1)
    return x / np.sqrt((x / np.abs(x).max(1, keepdims=True)) ** 2 @ np.ones(x.shape[1]))[:, None] / np.abs(x).max(1, keepdims=True)


def moment_kernel(size: int):
    """Sums of the unit vectors and of their products, one row an entry and partition."""

    def kernel(batches: Iterator):
        import pyarrow as pa

        total = np.zeros(size * size + size + 1)
        for batch in batches:
            if batch.num_rows:
                u = unit(batch.column(0).to_pylist())
                total += np.concatenate([(u.T @ u).ravel(), u.sum(0), [len(u)]])
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(total)), pa.int64()), pa.array(total)], ["at", "x"])

    return kernel


def principal(vectors: DataFrame, size: int) -> np.ndarray:
    """The leading principal dimensions of the unit vectors of the given size, as columns."""
    total = np.zeros(size * size + size + 1)
    for r in vectors.where(F.col("size") == size).select("vector").mapInArrow(moment_kernel(size), "at long, x double").groupBy("at").agg(F.sum("x").alias("x")).collect():  # size**2 sums
        total[r["at"]] = r["x"]
    n = max(total[-1], 1)
    mean = total[size * size : -1] / n
    _, v = np.linalg.eigh(total[: size * size].reshape(size, size) / n - np.outer(mean, mean))
    return v[:, ::-1][:, :DIMENSIONS]


def placed_kernel(v: np.ndarray, width: float):
    """label, size, rep, m, vector -> the same with cells c0.. and the projection; other sizes lie in one cell."""

    def kernel(batches: Iterator):
        import pyarrow as pa

        for batch in batches:
            p = np.zeros((batch.num_rows, DIMENSIONS))
            same = np.flatnonzero(batch.column(1).to_numpy() == len(v))
            if len(same):
                p[same, : v.shape[1]] = unit(batch.column(4).take(pa.array(same)).to_pylist()) @ v
            cells = np.floor(p[:, :GRID] / width).astype(np.int32)
            yield pa.RecordBatch.from_arrays([*batch.columns, *[pa.array(np.ascontiguousarray(cells[:, i])) for i in range(GRID)], pa.array([r.tobytes() for r in p], pa.binary()), pa.FixedSizeListArray.from_arrays(pa.array(p.ravel()), DIMENSIONS).cast(pa.list_(pa.float64()))], [*batch.schema.names, *[f"c{i}" for i in range(GRID)], "place", "point"])

    return kernel


def block_kernel(batches: Iterator):
    """Ordered rows of one partition -> the same with the number of their block, which holds one label and size."""
    import pyarrow as pa

    block, held, last = -1, 0, None
    for batch in batches:
        out = []
        for key in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            if key != last or held == BLOCK:
                block, held, last = block + 1, 0, key
            held += 1
            out.append(block)
        yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(out, pa.int64())], [*batch.schema.names, "seq"])


def join_sequences(u: np.ndarray, p: np.ndarray, x: np.ndarray, y: np.ndarray, reach: float, meet) -> None:
    """Calls meet with the index arrays of parts of x and y that are not provably distant; x and y may be one."""
    gap = np.maximum(np.maximum(p[x].min(0) - p[y].max(0), p[y].min(0) - p[x].max(0)), 0)
    if gap @ gap > reach * reach:
        return
    if len(x) <= BOTTOM and len(y) <= BOTTOM:
        meet(x, y)
        return
    if x is y:
        a, b = x[: len(x) // 2], x[len(x) // 2 :]
        for q in (a, b):
            join_sequences(u, p, q, q, reach, meet)
        join_sequences(u, p, a, b, reach, meet)
    elif len(x) >= len(y):
        for q in (x[: len(x) // 2], x[len(x) // 2 :]):
            join_sequences(u, p, q, y, reach, meet)
    else:
        for q in (y[: len(y) // 2], y[len(y) // 2 :]):
            join_sequences(u, p, x, q, reach, meet)


def task_kernel(cosine: float, reach: float):
    """A task's rows: side, seq-ordered vectors -> (rep, more links, joined rep or null)."""

    def kernel(table):
        import pyarrow as pa

        order = np.lexsort([table.column("rep").to_numpy(), *[table.column(f"c{i}").to_numpy() for i in reversed(range(GRID))], table.column("side").to_numpy()])
        table = table.take(pa.array(order))
        side, rep, m = (table.column(c).to_numpy() for c in ("side", "rep", "m"))
        raw = np.frombuffer(b"".join(table.column("vector").to_pylist()), np.float64).reshape(len(rep), -1)
        u, p = unit(table.column("vector").to_pylist()), np.frombuffer(b"".join(table.column("place").to_pylist()), np.float64).reshape(len(rep), -1)
        norm = np.sqrt((raw * raw).sum(1))
        count, forest = np.zeros(len(rep), np.int64), Forest(len(rep))
        pairs: list[tuple[int, int]] = []

        def meet(x: np.ndarray, y: np.ndarray) -> None:
            near = np.argwhere(u[x] @ u[y].T >= cosine - 1e-9)
            for i, j in near.tolist():
                i, j = int(x[i]), int(y[j])
                if x is y and j <= i:
                    continue
                exact = float(raw[i] @ raw[j]) / (norm[i] * norm[j])
                if (exact if math.isfinite(exact) and norm[i] * norm[j] > 1e-300 else float(u[i] @ u[j])) < cosine:
                    continue
                count[i] += m[j]
                count[j] += m[i]
                if forest.join(i, j):
                    pairs.append((i, j))

        split = int((side == 1).sum())
        every = np.arange(len(rep))
        if split and split < len(rep):
            join_sequences(u, p, every[:split], every[split:], reach, meet)
        else:
            join_sequences(u, p, every, every, reach, meet)
        some = np.flatnonzero(count)
        return pa.table({
            "rep": pa.array(np.concatenate([rep[some], [rep[i] for i, _ in pairs]]).astype(np.int64)),
            "more": pa.array(np.concatenate([count[some], np.zeros(len(pairs), np.int64)]).astype(np.int64)),
            "other": pa.array([None] * len(some) + [int(rep[j]) for _, j in pairs], pa.int64()),
        })

    return kernel


def near_duplicates(vectors: DataFrame, cosine: float = COSINE) -> DataFrame:
    """(vec_id, label, n_links, component_id, kept) for each row of vectors.

    Rows of one label are linked where the cosine of their embeddings, in double precision, is
    at least cosine; embeddings of different lengths never. component_id is the smallest vec_id
    reachable, kept says whether it is the row's own. Vectors that are null, empty, zero or hold
    null or non-finite components, and those without label or id, link with nothing. Repeated
    rows count as other vectors. Equal vectors are joined once, with their number as weight.
    """
    width = math.sqrt(2 - 2 * cosine) + 1e-9
    read = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), "embedding", F.col("label").cast("string").alias("label"))
    named = staged(read.mapInArrow(named_kernel, "vec_id long, label string, size long, h1 long, h2 long, vector binary"), "named")
    good = named.where("size is not null and vec_id is not null")
    groups = staged(good.groupBy("label", "size", "h1", "h2").agg(F.min("vec_id").alias("rep"), F.count("*").alias("m")), "groups")
    ones = staged(good.select("label", "size", "h1", "h2", F.col("vec_id").alias("rep"), "vector").join(groups, ["label", "size", "h1", "h2", "rep"]).dropDuplicates(["label", "size", "rep", "h1", "h2"]).select("label", "size", "rep", "m", "vector"), "ones")
    common = ones.groupBy("size").count().orderBy(F.desc("count"), "size").limit(1).collect()
    size = common[0]["size"] if common else 1
    cells = [f"c{i}" for i in range(GRID)]
    fields = "label string, size long, rep long, m long, vector binary, " + ", ".join(f"{c} int" for c in cells) + ", place binary, point array<double>"
    placed = staged(ones.mapInArrow(placed_kernel(principal(ones, size), width), fields), "placed")
    n = placed.count()
    order = ["label", "size", *cells, "place", "rep"]
    ordered = placed.repartitionByRange(max(1, min(20_000, n // (2 * BLOCK))), *order).sortWithinPartitions(*order)
    blocks = staged(ordered.mapInArrow(block_kernel, f"{fields}, seq long").withColumn("block", F.spark_partition_id().cast("long") * (1 << 32) + F.col("seq")).drop("seq"), "blocks")
    discard(ones, placed)
    box = [f(F.col("point")[i]).alias(f"{name}{i}") for i in range(DIMENSIONS) for name, f in (("l", F.min), ("h", F.max))]
    boxes = staged(blocks.groupBy("label", "size", "block").agg(*box), "boxes")
    at = staged(blocks.select("label", "size", "block", "c0", "c1").distinct(), "at")
    around = F.explode(F.array(*[F.struct((F.col("c0") + i).alias("c0"), (F.col("c1") + j).alias("c1")) for i in (-1, 0, 1) for j in (-1, 0, 1)]))
    near = at.withColumn("to", around).select("label", "size", F.col("to.c0").alias("c0"), F.col("to.c1").alias("c1"), F.col("block").alias("q"))
    met = at.withColumnRenamed("block", "p").join(near, ["label", "size", "c0", "c1"]).where("p <= q").select("p", "q").distinct()
    sides = [boxes.select(F.col("block").alias(x), *[F.col(f"{s}{i}").alias(f"{x}{s}{i}") for i in range(DIMENSIONS) for s in "lh"]) for x in "pq"]
    gap = sum((F.pow(F.greatest(F.col(f"pl{i}") - F.col(f"qh{i}"), F.col(f"ql{i}") - F.col(f"ph{i}"), F.lit(0.0)), 2) for i in range(DIMENSIONS)), F.lit(0.0))
    pairs = staged(met.join(sides[0], "p").join(sides[1], "q").where(gap <= width * width).select("p", "q"), "pairs")
    rows = pairs.select("p", "q", F.lit(1).alias("side"), F.col("p").alias("block")).unionByName(pairs.where("p <> q").select("p", "q", F.lit(2).alias("side"), F.col("q").alias("block")))
    found = staged(rows.join(blocks.drop("point"), "block").select("p", "q", "side", "rep", "m", "vector", "place", *cells).groupBy("p", "q").applyInArrow(task_kernel(cosine, width), "rep long, more long, other long"), "found")
    discard(blocks, boxes, at, pairs)
    label = components(found.where("other is not null"), "rep", "other").select(F.col("node").alias("rep"), "component")
    counts = found.groupBy("rep").agg(F.sum("more").alias("more"))
    by = staged(groups.join(counts, "rep", "left").join(label, "rep", "left").select("label", "size", "h1", "h2", (F.coalesce("more", F.lit(0)) + F.col("m") - 1).alias("n_links"), F.coalesce("component", "rep").alias("component")), "by")
    both = named.drop("vector").join(by, ["label", "size", "h1", "h2"], "left")
    own = F.col("vec_id").isNotNull()
    component = F.when(own, F.coalesce("component", "vec_id"))
    return both.select("vec_id", "label", F.when(own, F.coalesce("n_links", F.lit(0))).otherwise(0).cast("long").alias("n_links"), component.alias("component_id"), (component == F.col("vec_id")).alias("kept"))
