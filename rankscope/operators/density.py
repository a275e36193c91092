"""Baseline: subspace clustering on a density grid, with or without the score or rank as one more dimension.

Units of equal width that hold a share of all items are dense. Items of the same units are one
cell with a count, so D is read once and the levels grow over cells. Dense units of k dimensions
join to candidates of k+1; a candidate is counted by the cells that lie in all its units.
Adjacent dense units of a subspace form regions, which a few maximal boxes describe.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rankscope.operators.buckets import WIDTH, Domain, attr_domains
from rankscope.operators.subspaces import met
from rankscope.plans.staging import discard, staged
from rankscope.sources.catalog import ORDERED

#: Cells that are looked at together, as bits.
BLOCK = 4096


def equi_width(df: DataFrame, attrs: list[str], bins: int = 5) -> list[Domain]:
    """Five bins an attribute over the whole table; positions are the bins' numbers, empty ones included."""
    domains = attr_domains(df, dict.fromkeys(attrs, ORDERED), bins, mode=WIDTH, drop_single=False)
    for d in domains:
        for b in d.buckets:
            b.pos = int(b.code)
    return domains


def unit_members(df: DataFrame, domains: list[Domain]) -> DataFrame:
    """(item_id, units): the one-dimensional units of each item, sorted by attribute; a missing value lies in none."""
    parts = [F.concat(F.lit(f"{d.attr}#"), d.position().cast("string")) for d in sorted(domains, key=lambda d: d.attr)]
    return df.select("item_id", F.array_compact(F.array(*parts)).alias("units"))


def with_rank_bins(df: DataFrame, bins: int = 5) -> DataFrame:
    """df with rank_bin, the fifth of the ranking an item lies in, by cut points of the score."""
    cuts = df.agg(F.percentile_approx("score", [i / bins for i in range(1, bins)], 100_000)).first()[0]
    out = F.lit(bins)
    for i, c in reversed(list(enumerate(cuts))):
        out = F.when(F.col("score") < c, i + 1).otherwise(out)
    return df.withColumn("rank_bin", F.lit(bins + 1) - out)


def dense_units(members: DataFrame, theta: float, max_dim: int | None = None, max_level_rows: int = 1_000_000) -> DataFrame:
    """(dim, units, support, share): all dense units, level by level.

    The driver holds a level as numbers of one-dimensional units, at most max_level_rows rows; tasks count candidates over bits.
    """
    spark = members.sparkSession
    cells = staged(members.groupBy("units").agg(F.count("*").alias("n")).repartition(2 * spark.sparkContext.defaultParallelism), "cells")
    none = F.array(F.lit(None).cast("string"))  # stands for all items
    ones = {r.unit: r.support for r in cells.select("n", F.explode(F.concat(none, "units")).alias("unit")).groupBy("unit").agg(F.sum("n").alias("support")).collect()}  # attributes x bins
    total = ones.pop(None, 0)
    least = max(1, math.ceil(theta * total - 1e-9))
    names = sorted((u for u, n in ones.items() if n >= least), key=lambda u: (u.split("#")[0], u))
    attrs = np.unique([u.split("#")[0] for u in names], return_inverse=True)[1]
    blocks = staged(packed(cells, names), "blocks")
    level, support = np.arange(len(names), dtype=np.int16)[:, None], np.array([ones[u] for u in names], dtype=np.int64)
    out = level_rows(spark, level, support)
    while len(level) and (max_dim is None or level.shape[1] < max_dim):
        found = [(np.zeros((0, level.shape[1] + 1), np.int16), np.zeros(0, np.int64))]
        for some in joined(level, attrs):
            counted = supports(blocks, len(names), some).groupBy("cand").agg(F.sum("support").alias("support")).where(F.col("support") >= least).toArrow().sort_by("cand")
            found.append((some[counted["cand"].to_numpy()], counted["support"].to_numpy()))
            if sum(len(x) for x, _ in found) > max_level_rows:
                raise ValueError(f"over {max_level_rows} dense units of {level.shape[1] + 1} dimensions; raise theta or set max_dim")
        level, support = (np.concatenate(x) for x in zip(*found, strict=True))
        if len(level):
            out = out.unionByName(level_rows(spark, level, support))
    discard(blocks, cells)
    named = F.transform("codes", lambda c: F.element_at(F.array(*map(F.lit, names)).cast("array<string>"), c.cast("int") + 1))
    return out.select("dim", named.alias("units"), "support", F.round(F.col("support") / total, 6).alias("share"))


def level_rows(spark, level: np.ndarray, support: np.ndarray) -> DataFrame:
    """(dim, codes, support) of units given as rows of numbers."""
    import pyarrow as pa

    codes = pa.FixedSizeListArray.from_arrays(pa.array(level.ravel()), level.shape[1]).cast(pa.list_(pa.int16()))
    rows = pa.table({"dim": pa.array(np.full(len(level), level.shape[1], np.int32)), "codes": codes, "support": pa.array(support)})
    return spark.createDataFrame(rows, "dim int, codes array<short>, support long")


def joined(level: np.ndarray, attrs: np.ndarray, most: int = 500_000) -> Iterator[np.ndarray]:
    """Candidates of one more dimension: rows of a sorted level that differ in the last unit alone, of different attributes; in order, some most at a time."""
    new = (level[1:, :-1] != level[:-1, :-1]).any(axis=1)
    run = np.concatenate(([0], np.cumsum(new)))
    place = run * (len(attrs) + 1) + attrs[level[:, -1]]
    start, end = np.searchsorted(place, place, "right"), np.searchsorted(run, run, "right")
    sums = np.cumsum(end - start)
    at = 0
    while at < len(level):
        to = max(at + 1, int(np.searchsorted(sums, (sums[at - 1] if at else 0) + most, "right")))
        n = (end - start)[at:to]
        left = np.repeat(np.arange(at, to), n)
        right = np.arange(len(left)) - np.repeat(np.cumsum(n) - n, n) + np.repeat(start[at:to], n)
        if len(left):
            yield np.concatenate((level[left], level[right, -1:]), axis=1)
        at = to


def bits_of(units, names: list[str], spots: np.ndarray | None = None, size: int | None = None) -> np.ndarray:
    """Bits of cells, given as an Arrow array of their units, by name: a row a name, the cells at their spots or in order."""
    import pyarrow as pa
    import pyarrow.compute as pc

    at = pc.index_in(pc.list_flatten(units), value_set=pa.array(names, pa.string())).to_numpy(zero_copy_only=False)
    cell = pc.list_parent_indices(units).to_numpy()
    known = ~np.isnan(at.astype(float))
    has = np.zeros((len(names), size or -(-len(units) // 64) * 64), bool)
    has[at[known].astype(int), cell[known] if spots is None else spots[cell[known]]] = True
    return np.packbits(has, axis=1).view(np.uint64)


def packed(cells: DataFrame, names: list[str]) -> DataFrame:
    """(bits, counts): blocks of cells as bits by name, and the numbers of their items as bits, the lowest first."""

    def pack(batches):
        import pyarrow as pa

        for batch in batches:
            for i in range(0, batch.num_rows, BLOCK):
                b = batch.slice(i, BLOCK)
                bits = bits_of(b.column("units"), names)
                n = np.zeros(-(-b.num_rows // 64) * 64, np.int64)
                n[: b.num_rows] = b.column("n").to_numpy()
                counts = np.packbits([(n >> k) & 1 for k in range(int(n.max()).bit_length())], axis=1)
                yield pa.RecordBatch.from_arrays([pa.array([x.tobytes()], pa.binary()) for x in (bits, counts)], names=["bits", "counts"])

    return cells.select("units", "n").mapInArrow(pack, "bits binary, counts binary")


def supports(blocks: DataFrame, n_names: int, cands: np.ndarray, step: int = 2048) -> DataFrame:
    """(cand, support): items of each candidate, a row of numbers of names, by task."""

    def count(batches):
        import pyarrow as pa

        out = np.zeros(len(cands), np.int64)
        for batch in batches:
            for raw, number in zip(batch.column("bits").to_pylist(), batch.column("counts").to_pylist(), strict=True):
                bits = np.frombuffer(raw, np.uint64).reshape(n_names, -1)
                counts = np.frombuffer(number, np.uint64).reshape(-1, bits.shape[1])
                for s in range(0, len(cands), step):
                    some = cands[s : s + step]
                    both = bits[some[:, 0]]
                    for k in range(1, some.shape[1]):
                        both &= bits[some[:, k]]
                    for k, plane in enumerate(counts):
                        out[s : s + step] += np.bitwise_count(both & plane).sum(axis=1, dtype=np.int64) << k
        full = np.flatnonzero(out)
        yield pa.RecordBatch.from_arrays([pa.array(full.astype(np.int32)), pa.array(out[full])], names=["cand", "support"])

    return blocks.mapInArrow(count, "cand int, support long")


def subspace_of(units):
    return F.array_join(F.transform(units, lambda u: F.split_part(u, F.lit("#"), F.lit(1))), "&")


def dense_regions(units: DataFrame) -> DataFrame:
    """units with region, the least unit of their connected component: units of a subspace touch where one place differs by one.

    The units of a subspace hold a share of all items each, so they are few; those of some subspaces come together in a task.
    """

    def connect(batches):
        import pyarrow as pa

        batches = list(batches)
        if not batches:
            return
        table = pa.Table.from_batches(batches)
        keys, spots = table["key"].to_pylist(), []
        for us in table["units"].to_pylist():
            parts = [u.split("#") for u in us]
            spots.append((tuple(p[0] for p in parts), tuple(int(p[1]) for p in parts)))
        at = {s: i for i, s in enumerate(spots)}
        root = list(range(len(spots)))

        def top(i):
            while root[i] != i:
                root[i] = root[root[i]]
                i = root[i]
            return i

        for i, (subspace, places) in enumerate(spots):
            for k, p in enumerate(places):
                j = at.get((subspace, (*places[:k], p + 1, *places[k + 1 :])))
                if j is not None:
                    a, b = top(i), top(j)
                    if keys[b] < keys[a]:
                        a, b = b, a
                    root[b] = a
        yield from table.append_column("region", pa.array([keys[top(i)] for i in range(len(spots))], pa.string())).to_batches()

    keyed = units.select(F.array_join("units", "&").alias("key"), "*")
    fields = ", ".join(f"{c} {t}" for c, t in keyed.dtypes)
    return keyed.repartition(subspace_of(F.col("units"))).mapInArrow(connect, f"{fields}, region string")


def cover_boxes(regions: DataFrame) -> DataFrame:
    """(subspace, region, box, n_units, n_items): maximal boxes that cover each region, greedy from the least unit left, redundant ones dropped.

    A region's units come together in one call; they are metadata of a grid, at most max_level_rows.
    """
    import pandas as pd

    def cover(pdf: pd.DataFrame) -> pd.DataFrame:
        names = [u.split("#")[0] for u in pdf.units.iloc[0]]
        support = {tuple(int(u.split("#")[1]) for u in us): s for us, s in zip(pdf.units, pdf.support, strict=True)}
        left, boxes = set(support), []

        def cells(lo, hi):
            out = [()]
            for a, b in zip(lo, hi, strict=True):
                out = [c + (x,) for c in out for x in range(a, b + 1)]
            return out

        while left:
            lo = list(min(left))
            hi = list(lo)
            for i in range(len(lo)):
                for ends, step in ((lo, -1), (hi, 1)):
                    while True:
                        a, b = list(lo), list(hi)
                        a[i] = b[i] = ends[i] + step
                        if not all(c in support for c in cells(a, b)):
                            break
                        ends[i] += step
            boxes.append(cells(lo, hi))
            left -= set(boxes[-1])
        boxes.sort(key=lambda b: (len(b), b))
        for b in list(boxes):
            others = set().union(*[set(x) for x in boxes if x is not b]) if len(boxes) > 1 else set()
            if set(b) <= others:
                boxes.remove(b)
        text = lambda b: " and ".join(f"{n} in [{min(c[i] for c in b)}, {max(c[i] for c in b)}]" for i, n in enumerate(names))
        return pd.DataFrame([("&".join(names), pdf.region.iloc[0], text(b), len(b), sum(support[c] for c in b)) for b in boxes], columns=["subspace", "region", "box", "n_units", "n_items"])

    rows = regions.select(subspace_of(F.col("units")).alias("subspace"), "region", "units", "support")
    return rows.groupBy("subspace", "region").applyInPandas(cover, "subspace string, region string, box string, n_units long, n_items long")


def prune_subspaces(units: DataFrame) -> DataFrame:
    """(dim, subspace, covered, kept): of each dimension the subspaces of larger coverage, cut where the code of both parts is shortest."""
    import pandas as pd

    covered = units.groupBy("dim", subspace_of(F.col("units")).alias("subspace")).agg(F.sum("support").alias("covered"))

    def cut(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["covered", "subspace"], ascending=[False, True], ignore_index=True)
        x = pdf.covered.to_numpy(float)
        best, at = math.inf, len(x)
        for i in range(1, len(x) + 1):
            parts = [p for p in (x[:i], x[i:]) if len(p)]
            size = sum(math.log2(max(math.ceil(p.mean()), 1)) + sum(math.log2(max(abs(v - math.ceil(p.mean())), 1)) for v in p) for p in parts)
            if size < best - 1e-12:
                best, at = size, i
        return pdf.assign(kept=pdf.index < at)

    return covered.groupBy("dim").applyInPandas(cut, "dim int, subspace string, covered long, kept boolean")


def maximal_units(units: DataFrame) -> DataFrame:
    """Units of subspaces that no dense unit of one more dimension extends."""
    big = units.where("dim > 1").select("units", F.explode(F.sequence(F.lit(0), F.size("units") - 1)).alias("drop"))
    below = big.select(F.array_join(F.filter("units", lambda x, i: i != F.col("drop")), "&").alias("key")).distinct()
    return units.withColumn("key", F.array_join("units", "&")).join(below, "key", "left_anti").drop("key")


def region_members(members: DataFrame, regions: DataFrame) -> DataFrame:
    """(region, item_id): items of the dense units of each region."""
    keyed = regions.select(F.concat_ws("/", "dim", "region").alias("region"), F.col("units").alias("ids"))
    rows = members.select("item_id", F.lit(0.0).alias("score"), F.col("units").alias("has"))
    return met(rows, keyed, "region").select("region", "item_id").distinct()


def scored_cells(members: DataFrame, df: DataFrame, line: float) -> DataFrame:
    """(cell, units, n, good, high, low): items of the same units as one row, with how many score at least line, and the ends of their scores."""
    rows = members.join(df.select("item_id", "score"), "item_id")
    cells = rows.groupBy("units").agg(F.count("*").alias("n"), F.count_if(F.col("score") >= line).alias("good"), F.max("score").alias("high"), F.min("score").alias("low"))
    return cells.repartition(2 * members.sparkSession.sparkContext.defaultParallelism).withColumn("cell", F.monotonically_increasing_id())


def region_cells(cells: DataFrame, regions: DataFrame) -> DataFrame:
    """(region, block, held): the cells of each region as bits over a block of cells, as a cell lies in a region of nearly every subspace.

    Cell c is bit c % BLOCK of block c // BLOCK. What a task sees of a block is a row a region, so rows of a block hold different cells.
    """
    asked = regions.select(F.concat_ws("/", "dim", "region").alias("region"), "units").toArrow()  # metadata of a grid
    order = np.argsort(codes := asked["region"].combine_chunks().dictionary_encode().indices.to_numpy(), kind="stable")
    asked, codes = asked.take(order), codes[order]
    starts = np.flatnonzero(np.concatenate(([True], codes[1:] != codes[:-1]))) if len(codes) else np.zeros(0, int)
    wanted = asked["units"].to_pylist()
    names = sorted({u for us in wanted for u in us})
    number = {u: i for i, u in enumerate(names)}
    most = max(map(len, wanted), default=1)
    units = np.array([[number[u] for u in us] + [number[us[0]]] * (most - len(us)) for us in wanted], np.int32).reshape(-1, most)
    regions_of, ends = asked["region"].combine_chunks().take(starts), np.append(starts[1:], len(units))

    def hold(batches):
        import pyarrow as pa

        for batch in batches:
            cell = batch.column("cell").to_numpy()
            for block in np.unique(cell // BLOCK):
                rows = np.flatnonzero(cell // BLOCK == block)
                bits = bits_of(batch.column("units").take(pa.array(rows)), names, cell[rows] % BLOCK, BLOCK)
                at = 0
                while at < len(starts):
                    to = max(at + 1, int(np.searchsorted(ends, starts[at] + 4096, "right")))
                    some = units[starts[at] : ends[to - 1]]
                    both = bits[some[:, 0]]
                    for k in range(1, most):
                        both &= bits[some[:, k]]
                    held = np.bitwise_or.reduceat(both, starts[at:to] - starts[at], axis=0)
                    full = np.flatnonzero(held.any(axis=1))
                    yield pa.RecordBatch.from_arrays([regions_of.take(pa.array(at + full)), pa.array(np.full(len(full), block, np.int64)), pa.array([held[i].tobytes() for i in full], pa.binary())], names=["region", "block", "held"])
                    at = to

    return cells.select("cell", "units").mapInArrow(hold, "region string, block long, held binary")


def by_block(cells: DataFrame, inside: DataFrame, kernel, schema: str) -> DataFrame:
    """What kernel makes of the regions of a block, their rows of bits, and the columns of its cells, laid out by spot."""

    def run(held, own):
        spot, columns = own["spot"].to_numpy(), {}
        for c, none in (("n", 0), ("good", 0), ("high", -np.inf), ("low", np.inf)):
            columns[c] = np.full(BLOCK, none)
            columns[c][spot] = own[c].fill_null(none).to_numpy()
        bits = np.frombuffer(b"".join(held["held"].to_pylist()), np.uint8).reshape(-1, BLOCK // 8)
        return kernel(held["region"], bits, columns)

    spots = cells.select(F.floor(F.col("cell") / BLOCK).alias("block"), F.pmod("cell", F.lit(BLOCK)).cast("int").alias("spot"), "n", "good", "high", "low")
    return inside.groupBy("block").cogroup(spots.groupBy("block")).applyInArrow(run, schema)


def covered_items(cells: DataFrame, inside: DataFrame) -> DataFrame:
    """One row: the items of cells that lie in any region."""

    def cover(_, bits, own):
        import pyarrow as pa

        any_of = np.unpackbits(np.bitwise_or.reduce(bits, axis=0)).astype(bool) if len(bits) else np.zeros(BLOCK, bool)
        return pa.table({"n": pa.array([int(own["n"][any_of].sum())], pa.int64())})

    return by_block(cells, inside, cover, "n long").agg(F.coalesce(F.sum("n"), F.lit(0)).alias("covered"))


def region_purity(cells: DataFrame, inside: DataFrame) -> DataFrame:
    """By region what measures.purity says of its items, from cells."""

    def mix(regions, bits, own):
        import pyarrow as pa

        found = [(np.zeros(0, int), *[np.zeros(0, int)] * 2, *[np.zeros(0)] * 2)]
        for i in range(0, len(bits), 256):
            at, spot = np.nonzero(np.unpackbits(bits[i : i + 256], axis=1))
            starts = np.flatnonzero(np.diff(at, prepend=-1))
            by = zip((np.add, np.add, np.maximum, np.fmin), ("n", "good", "high", "low"), strict=True)  # NaN is the largest score
            found.append((i + at[starts], *[f.reduceat(own[c][spot], starts) for f, c in by]))
        at, n, good, high, low = (np.concatenate(x) for x in zip(*found, strict=True))
        none = (high == -np.inf) & (low == np.inf)
        return pa.table([regions.take(pa.array(at)), pa.array(n), pa.array(good), pa.array(high, mask=none), pa.array(low, mask=none)], names=["region", "n", "good", "high", "low"])

    rows = by_block(cells, inside, mix, "region string, n long, good long, high double, low double").groupBy("region")
    return rows.agg(F.sum("n").alias("n"), F.round(F.sum("good") / F.sum("n"), 6).alias("purity"), F.round(F.max("high") - F.min("low"), 6).alias("spread"))


def kmeans_items(df: DataFrame, attrs: list[str], k: int = 10, seed: int = 42) -> DataFrame:
    """Contrast without ranking: items grouped by their scaled attributes alone."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.functions import array_to_vector

    ends = df.agg(*[f(F.col(a).cast("double")).alias(f"{p}{a}") for a in attrs for p, f in (("l_", F.min), ("h_", F.max))]).first()
    scaled = [F.coalesce((F.col(a).cast("double") - ends[f"l_{a}"]) / ((ends[f"h_{a}"] - ends[f"l_{a}"]) or 1.0), F.lit(0.5)) for a in attrs]
    rows = df.select("item_id", "score", array_to_vector(F.array(*scaled)).alias("features"))
    return KMeans(k=k, seed=seed, maxIter=10).fit(rows).transform(rows).select("item_id", "score", F.col("prediction").alias("grp"))
