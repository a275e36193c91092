"""Near-duplicate documents by b-bit MinHash.

A text's set of word shingles is hashed and reduced to MINIMA minima. Bands of minima file sets
into buckets; the minima's low two bits, packed, estimate the similarity of two sets of a
bucket by counting equal bits, corrected for bits that agree by chance. Pairs whose estimate
is not clearly below the limit are confirmed on the full sets.

No bucket's pairs are ever listed. Equal sets are one row. The sets of a bucket gather in
blocks of bounded size under the smallest set of their buckets, and a task compares one block
with that set and itself, in memory, and returns only the links that join something. Blocks of
which all sets are joined by then are done; the others meet, two blocks a task, where they share
a bucket and neither their sizes nor their components rule links out.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rankscope.llm.common import Forest, WordIds, binaries, components, discard, hashed, staged, windows

WORDS, PERCENT = 5, 80
ROWS, BANDS = 6, 40
MINIMA = ROWS * BANDS
#: Sets a block may hold. A task holds two blocks and their full sets.
BLOCK = 96
#: Estimates below the limit by this much rule a pair out: about six deviations of MINIMA two-bit minima.
SLACK = 0.18


def shingle_set(data: bytes | None, ids: WordIds, k: int) -> np.ndarray:
    """Sorted hashes of the distinct shingles; ASCII letters in lower case, a short text is one shingle."""
    a = hashed(data.lower().split(), ids) if data else np.zeros(0, np.uint64)
    return np.unique(windows(a, k) if len(a) >= k else windows(a, len(a)) if len(a) else a)


def minima(s: np.ndarray, turn: np.ndarray, factor: np.ndarray) -> np.ndarray:
    x = s.astype(np.uint32)
    out = np.full(MINIMA, 0xFFFFFFFF, np.uint32)
    for at in range(0, len(x), 512):
        np.minimum(out, ((x[None, at : at + 512] ^ turn) * factor).min(1), out)
    return out


def constants() -> tuple[np.ndarray, np.ndarray]:
    r = np.random.default_rng(20)
    return r.integers(0, 1 << 32, (MINIMA, 1), dtype=np.uint32), r.integers(0, 1 << 31, (MINIMA, 1), dtype=np.uint32) * np.uint32(2) + np.uint32(1)


def packed(m: np.ndarray) -> bytes:
    """The low two bits of each minimum."""
    low = (m & 3).astype(np.uint8).reshape(-1, 4)
    return (low[:, 0] | low[:, 1] << 2 | low[:, 2] << 4 | low[:, 3] << 6).tobytes()


def estimates(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Similarity of each row of a with each of b (packed minima), corrected for chance."""
    x = a[:, None, :] ^ b[None, :, :]
    differ = np.bitwise_count((x | (x >> 1)) & 0x55).sum(-1, dtype=np.int32)
    return ((1 - differ / MINIMA) - 0.25) / 0.75


def sets_kernel(k: int):
    """doc_id, text -> doc_id, n_shingles, k1, k2 (128-bit name of the set)."""

    def kernel(batches: Iterator):
        import pyarrow as pa

        ids = WordIds()
        for batch in batches:
            n, names = [], []
            for t in binaries(batch.column(1)):
                s = shingle_set(t, ids, k)
                n.append(len(s))
                names.append(xxhash.xxh3_128_digest(s.tobytes()))
            pair = np.frombuffer(b"".join(names), np.int64).reshape(-1, 2)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), pa.array(np.ascontiguousarray(pair[:, 0])), pa.array(np.ascontiguousarray(pair[:, 1]))], ["doc_id", "n_shingles", "k1", "k2"])

    return kernel


def signature_kernel(k: int):
    """rep, doc, t, k1, k2, text -> rep, doc, t, n, sig, bands, for the rows whose set has that name."""

    def kernel(batches: Iterator):
        import pyarrow as pa

        ids, (turn, factor) = WordIds(), constants()
        for batch in batches:
            n, sigs, bands, mine = [], [], [], []
            wanted = np.column_stack([batch.column(i).to_numpy(zero_copy_only=False) for i in (3, 4)]) if batch.num_rows else np.zeros((0, 2), np.int64)
            for name, t in zip(wanted, binaries(batch.column(5)), strict=True):
                s = shingle_set(t, ids, k)
                mine.append(xxhash.xxh3_128_digest(s.tobytes()) == name.tobytes())
                if not mine[-1]:
                    continue
                m = minima(s, turn, factor)
                n.append(len(s))
                sigs.append(packed(m))
                bands += [xxhash.xxh3_64_intdigest(m[ROWS * b : ROWS * (b + 1)].tobytes(), b) for b in range(BANDS)]
            ends = pa.array(np.arange(len(n) + 1) * BANDS, pa.int32())
            own = batch.filter(pa.array(mine, pa.bool_()))
            yield pa.RecordBatch.from_arrays([own.column(0), own.column(1), own.column(2), pa.array(n, pa.int64()), pa.array(sigs, pa.binary()), pa.ListArray.from_arrays(ends, pa.array(np.array(bands, np.uint64).view(np.int64)))], ["rep", "doc", "t", "n", "sig", "bands"])

    return kernel


def confirm(n: np.ndarray, sigs: np.ndarray, sets: list[np.ndarray], label: list[int], split: int, percent: int) -> list[tuple[int, int]]:
    """Links that join sets not yet joined, among places before and after split (or all, at 0), each checked on the full sets.

    Exact similarities come from the counts of shared shingles of a set and all those it may link with.
    """
    forest, first = Forest(len(n)), {}
    for i, x in enumerate(label):
        if x in first:
            forest.join(first[x], i)
        first.setdefault(x, i)
    out: list[tuple[int, int]] = []
    left = range(split or len(n))
    est = estimates(sigs[: split or len(n)], sigs[split:])
    small, large = np.minimum(n[: split or len(n), None], n[None, split:]), np.maximum(n[: split or len(n), None], n[None, split:])
    maybe = (est >= percent / 100 - SLACK) & (100 * small >= percent * large) & (small > 0)
    for i in left:
        for j in (np.flatnonzero(maybe[i]) + split).tolist():
            if (not split and j <= i) or forest.root(i) == forest.root(j):
                continue
            a, b = (sets[i], sets[j]) if len(sets[i]) <= len(sets[j]) else (sets[j], sets[i])
            at = np.searchsorted(b, a)
            at[at == len(b)] = 0
            shared = int((b[at] == a).sum())
            if 100 * shared >= percent * (len(a) + len(b) - shared):
                forest.join(i, j)
                out.append((i, j))
    return out


def links_kernel(k: int, percent: int):
    """A group's rows: side, rep, label, n, sig, text -> (a, b). Side 1 is compared with side 2; alone, with itself."""

    def kernel(table):
        import pyarrow as pa

        side = table.column("side").to_numpy()
        order = np.lexsort((table.column("rep").to_numpy(), side))
        table = table.take(pa.array(order))
        side, rep = side[order], table.column("rep").to_numpy()
        keep = np.concatenate([[True], rep[1:] != rep[:-1]]) if len(rep) else np.zeros(0, bool)
        table, side, rep = table.filter(pa.array(keep)), side[keep], rep[keep]
        ids = WordIds()
        sets = [shingle_set(t, ids, k) for c in table.column("text").chunks for t in binaries(c)]
        sigs = np.frombuffer(b"".join(table.column("sig").to_pylist()), np.uint8).reshape(len(rep), -1)
        found = confirm(table.column("n").to_numpy(), sigs, sets, table.column("label").to_pylist(), int((side == 1).sum()) if side[-1] == 2 and side[0] == 1 else 0, percent)
        return pa.table({"a": pa.array([int(rep[i]) for i, _ in found], pa.int64()), "b": pa.array([int(rep[j]) for _, j in found], pa.int64())})

    return kernel


def links(docs: DataFrame, reps: DataFrame, k: int, percent: int) -> DataFrame:
    """(rep, label): components of the sets that have a link, by the smallest rep. reps: (rep, doc, k1, k2), one for each set, rep being its number and doc a document that has it."""
    texts = docs.select(F.col("doc_id").cast("long").alias("doc"), F.xxhash64("text").alias("t"), "text").where("doc is not null and text is not null")
    own = texts.join(reps, "doc").select("rep", "doc", "t", "k1", "k2", "text")
    signed = staged(own.mapInArrow(signature_kernel(k), "rep long, doc long, t long, n long, sig binary, bands array<long>"), "signed")
    filed = signed.select("rep", F.explode("bands").alias("band"))
    # a bucket goes by its smallest set; a set joins the smallest of its buckets
    buckets = staged(filed.groupBy("band").agg(F.min("rep").alias("least"), F.max("rep").alias("most")).where("least < most").select("band", "least"), "buckets")
    member = staged(filed.join(buckets, "band").select("rep", "band", "least"), "member")
    discard(buckets)
    heads = staged(member.groupBy("rep").agg(F.min("least").alias("head")), "heads")
    held = staged(signed.select("rep", "doc", "t", "n", "sig").join(heads, "rep").join(texts, ["doc", "t"]), "held")
    discard(signed, heads)

    def blocks(label: DataFrame | None) -> DataFrame:
        """(rep, head, n, label, block): sets of one component apart where they fill a block of their own."""
        rows = held.select("rep", "head", "n") if label is None else held.select("rep", "head", "n").join(label, "rep", "left")
        rows = rows.withColumn("label", F.col("rep") if label is None else F.coalesce("label", "rep")).withColumn("tier", F.floor(F.log(F.col("n").cast("double")) / F.log(F.lit(100.0 / percent))))
        sizes = staged(rows.groupBy("head", "tier", "label").agg(F.count("*").alias("m")), "sizes")
        large = sizes.where(F.col("m") >= BLOCK // 2).select("head", "tier", "label", "m")
        rest = sizes.where(F.col("m") < BLOCK // 2).groupBy("head", "tier").agg(F.sum("m").alias("rest"))
        placed_rows = staged(rows, "rows")
        placed = placed_rows.join(large, ["head", "tier", "label"], "left").join(rest, ["head", "tier"], "left")
        parts = lambda c: F.ceil(F.col(c) / float(BLOCK))
        out = staged(
            placed.select(
                "rep",
                "label",
                "tier",
                F.xxhash64(
                    "head", "tier", F.when(F.col("m").isNull(), F.lit(-1)).otherwise(F.col("label")), F.pmod(F.xxhash64(F.lit(3), F.when(F.col("m").isNull(), F.col("label")).otherwise(F.col("rep"))), F.when(F.col("m").isNull(), parts("rest")).otherwise(parts("m")))
                ).alias("block"),
                "head",
            ),
            "blocks",
        )
        discard(sizes, placed_rows)
        return out

    def compared(tasks: DataFrame, name: str) -> DataFrame:
        """tasks: (task, side, rep, label)."""
        rows = tasks.join(held.select("rep", "n", "sig", "text"), "rep").select("task", "side", "rep", "label", "n", "sig", "text")
        return staged(rows.groupBy("task").applyInArrow(links_kernel(k, percent), "a long, b long"), name)

    first = blocks(None)
    alone = first.select(F.col("block").alias("task"), F.lit(2).alias("side"), "rep", "label")
    heading = first.where("rep <> head").select(F.col("block").alias("task"), F.col("head").alias("rep")).distinct().select("task", F.lit(1).alias("side"), "rep", F.col("rep").alias("label"))
    found = compared(alone.unionByName(heading), "links")
    discard(first)
    label = components(found).select(F.col("node").alias("rep"), F.col("component").alias("label"))
    # sets in buckets of more than one component have pairs left to compare
    second = blocks(label)
    at = staged(member.select("rep", "band").join(second.select("rep", "label", "tier", "block"), "rep").groupBy("band", "block").agg(F.min("label").alias("low"), F.max("label").alias("high"), F.min("tier").alias("tier")), "at")
    mixed = staged(at.groupBy("band").agg(F.min("low").alias("l"), F.max("high").alias("h")).where("l < h").select("band"), "mixed")
    open_ = staged(at.join(mixed, "band", "left_semi"), "open")
    x, y = open_.alias("x"), open_.alias("y")
    meets = F.col("x.block") < F.col("y.block")
    near = F.abs(F.col("x.tier") - F.col("y.tier")) <= 1
    apart = (F.col("x.low") != F.col("x.high")) | (F.col("y.low") != F.col("y.high")) | (F.col("x.low") != F.col("y.low"))
    pairs = x.join(y, (F.col("x.band") == F.col("y.band")) & meets & near & apart).select(F.col("x.block").alias("p"), F.col("y.block").alias("q")).distinct()
    pairs = staged(pairs.withColumn("task", F.xxhash64("p", "q")), "pairs")
    inner = open_.where("low <> high").select("block").distinct().select(F.col("block").alias("task"), F.lit(2).alias("side"), "block")
    sides = pairs.select("task", F.lit(1).alias("side"), F.col("p").alias("block")).union(pairs.select("task", F.lit(2).alias("side"), F.col("q").alias("block"))).union(inner)
    more = compared(sides.join(second.select("block", "rep", "label"), "block").select("task", "side", "rep", "label"), "more")
    discard(held, member, second, at, mixed, open_, pairs)
    return components(found.unionByName(more)).select(F.col("node").alias("rep"), F.col("component").alias("label"))


def near_duplicates(docs: DataFrame, k: int = WORDS, percent: int = PERCENT) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept) for each row of docs.

    Two texts are linked where their sets of distinct k-word shingles share at least percent of
    their union. component_id is the smallest doc_id reachable, kept says whether it is the
    row's own. Words are runs of bytes other than space and \\x09-\\x0D, A-Z in lower case; a text
    of fewer than k words is one shingle; null and empty texts have no set and no link. Equal
    sets are linked, repeated rows with them; rows with a null id have component and kept null.
    """
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    named = staged(rows.mapInArrow(sets_kernel(k), "doc_id long, n_shingles long, k1 long, k2 long"), "sets")
    # sets are numbered, as several may share a repeated doc_id
    reps = named.where("n_shingles > 0").groupBy("k1", "k2").agg(F.min("doc_id").alias("doc")).where("doc is not null")
    reps = staged(reps.withColumn("rep", F.monotonically_increasing_id()), "reps")
    label = links(rows, reps, k, percent)
    grouped = staged(reps.join(label, "rep", "left").select("k1", "k2", "doc", F.coalesce("label", "rep").alias("group")), "grouped")
    least = grouped.groupBy("group").agg(F.min("doc").alias("label"))
    names = staged(grouped.join(least, "group").select("k1", "k2", "label"), "names")
    discard(grouped)
    both = named.join(names, ["k1", "k2"], "left")
    component = F.when(F.col("n_shingles") > 0, F.col("label")).otherwise(F.col("doc_id"))
    component = F.when(F.col("doc_id").isNotNull(), component)
    return both.select("doc_id", "n_shingles", component.alias("component_id"), (component == F.col("doc_id")).alias("kept"))


def one_of_each(docs: DataFrame, k: int = WORDS, percent: int = PERCENT) -> DataFrame:
    """docs with one row of each group of near duplicates, the one of the smallest doc_id; rows with a null id or text stay."""
    kept = near_duplicates(docs, k, percent).where("kept").select(F.col("doc_id").alias("_kept_id")).distinct()
    named = docs.where("doc_id is not null").join(staged(kept, "kept"), F.col("doc_id").cast("long") == F.col("_kept_id"), "left_semi")
    once = named.withColumn("_text_hash", F.xxhash64("text")).dropDuplicates(["doc_id", "_text_hash"]).select(*docs.columns)
    return once.unionByName(docs.where("doc_id is null"))
