"""Substring dedup by relative Lempel-Ziv parsing.

The reference blocks are the documents themselves. Their index holds the hash of each run of
WINDOW words that stands in more than one place, with the blocks it stands in. A document is
parsed greedily against it: a factor starts at a run found in another place and grows as long
as the runs that follow are found in the same block. At the boundary of two factors each run
that crosses it is looked up on its own, so the spans are exactly the words that repeated runs
cover, whichever blocks the greedy choice took.

Only runs that can repeat are ever sent: in each run the smallest hash of ANCHOR words is its
anchor, equal runs have equal anchors, and runs whose anchor stands in one place are left out
before anything is shuffled by run. Texts that stand in several rows are duplicates as a whole;
one of them stands for all in the index.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from rankscope.llm.common import WordIds, binaries, discard, hashed, staged, windows, within

WINDOW, ANCHOR = 35, 10
LEAST = -(1 << 63)


def anchors_of(a: np.ndarray, window: int, k: int) -> tuple[np.ndarray, np.ndarray]:
    """For each run of window words: the hash of its anchor, and the anchor's place."""
    g = windows(a, k)
    if len(a) < window:
        return g[:0], np.zeros(0, np.int64)
    view = np.lib.stride_tricks.sliding_window_view(g, window - k + 1)
    at = np.concatenate([view[i : i + 65536].argmin(1) for i in range(0, len(view), 65536)]) + np.arange(len(view))
    return g[at], at


def keyed(docs: DataFrame) -> DataFrame:
    text = F.coalesce("text", F.lit(""))
    return docs.withColumns({"_k1": F.xxhash64(text), "_k2": F.xxhash64(F.lit(1), text), "_id": F.coalesce(F.col("doc_id").cast("long"), F.lit(LEAST))})


def anchor_kernel(window: int, k: int):
    def kernel(batches: Iterator):
        import pyarrow as pa

        ids = WordIds()
        for batch in batches:
            k1, k2 = (batch.column(i).to_numpy(zero_copy_only=False) for i in (0, 1))
            out, counts, sizes = [], [], []
            for t in binaries(batch.column(2)):
                h, at = anchors_of(hashed(t.split(), ids), window, k) if t else (np.zeros(0, np.uint64), None)
                if len(h):
                    h, n = np.unique(h[np.concatenate([[True], at[1:] != at[:-1]])], return_counts=True)
                    out.append(h)
                    counts.append(n)
                sizes.append(len(h))
            yield pa.RecordBatch.from_arrays(
                [pa.array(np.repeat(k1, sizes)), pa.array(np.repeat(k2, sizes)), pa.array(np.concatenate(out).view(np.int64) if out else np.zeros(0, np.int64)), pa.array(np.concatenate(counts) if out else np.zeros(0, np.int64), pa.int64())],
                ["_k1", "_k2", "anchor", "n"],
            )

    return kernel


def window_kernel(window: int, k: int):
    """_k1, _k2, copies, least, most, anchors, text -> places and hashes of the runs with such an anchor."""

    def kernel(batches: Iterator):
        import pyarrow as pa

        ids = WordIds()
        for batch in batches:
            places, found, sizes = [], [], [0]
            anchors = batch.column(5)
            for i, t in enumerate(binaries(batch.column(6))):
                a = hashed(t.split(), ids)
                h, _ = anchors_of(a, window, k)
                at = np.flatnonzero(within(np.sort(anchors[i].values.to_numpy().view(np.uint64)), h))
                places.append(at)
                found.append(windows(a, window)[at])
                sizes.append(len(at))
            ends = pa.array(np.cumsum(sizes), pa.int32())
            flat = lambda x, dtype: pa.ListArray.from_arrays(ends, pa.array(np.concatenate(x).astype(dtype) if x else np.zeros(0, dtype)))  # noqa: B023, E731
            yield pa.RecordBatch.from_arrays([*batch.columns[:5], flat(places, np.int32), flat([x.view(np.int64) for x in found], np.int64)], ["_k1", "_k2", "copies", "least", "most", "starts", "hashes"])

    return kernel


def index_of(docs: DataFrame, window: int = WINDOW, k: int = ANCHOR) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(texts in several rows, runs that can repeat by text, index of the repeated runs)."""
    rows = keyed(docs.select("doc_id", "text").where("text is not null"))
    texts = staged(rows.groupBy("_k1", "_k2").agg(F.count("*").alias("copies"), F.min("_id").alias("least"), F.max("_id").alias("most")), "texts")
    anchors = rows.select("_k1", "_k2", "text").mapInArrow(anchor_kernel(window, k), "_k1 long, _k2 long, anchor long, n long")
    anchors = staged(anchors.groupBy("_k1", "_k2", "anchor").agg(F.max("n").alias("n")), "anchors")
    repeated = staged(anchors.groupBy("anchor").agg(F.sum("n").alias("n")).where("n > 1").select("anchor"), "repeated")
    ours = staged(anchors.select("_k1", "_k2", "anchor").join(repeated, "anchor", "left_semi").groupBy("_k1", "_k2").agg(F.collect_list("anchor").alias("anchors")), "ours")
    discard(anchors, repeated)
    wanted = staged(ours.join(texts, ["_k1", "_k2"]), "wanted")
    discard(ours)
    one = rows.withColumnRenamed("_id", "least").join(wanted, ["_k1", "_k2", "least"]).select("_k1", "_k2", "copies", "least", "most", "anchors", "text")
    runs = staged(one.mapInArrow(window_kernel(window, k), "_k1 long, _k2 long, copies long, least long, most long, starts array<int>, hashes array<long>"), "runs")
    discard(wanted)
    every = runs.select(F.least("copies", F.lit(2)).alias("copies"), "least", "most", F.explode("hashes").alias("hash"))
    index = staged(every.groupBy("hash").agg(F.sum("copies").alias("n"), F.min("least").alias("first"), F.max("most").alias("last")).where("n > 1").select("hash", "first", "last"), "index")
    return texts.where("copies > 1"), runs, index


def found_runs(docs: DataFrame, window: int = WINDOW, k: int = ANCHOR) -> DataFrame:
    """(_k1, _k2, copies, other, starts, refs) by text: for a text in several rows another of its rows,
    else the places of its repeated runs and for each the block it was found in."""
    copied, runs, index = index_of(docs, window, k)
    single = runs.where("copies = 1").select("_k1", "_k2", F.col("least").alias("own"), F.explode(F.arrays_zip("starts", "hashes")).alias("x")).select("_k1", "_k2", "own", F.col("x.starts").alias("start"), F.col("x.hashes").alias("hash"))
    hit = single.join(index, "hash").select("_k1", "_k2", "start", F.when(F.col("first") == F.col("own"), F.col("last")).otherwise(F.col("first")).alias("ref"))
    hits = hit.groupBy("_k1", "_k2").agg(F.collect_list(F.struct("start", "ref")).alias("hits"))
    none = F.array().cast("array<struct<start:int,ref:bigint>>")
    both = copied.select("_k1", "_k2", "copies", "least", "most", none.alias("hits")).unionByName(hits.select("_k1", "_k2", F.lit(1).cast("long").alias("copies"), F.lit(0).cast("long").alias("least"), F.lit(0).cast("long").alias("most"), "hits"))
    return staged(both, "found")


def parse(n: int, hits: list[tuple[int, int]], window: int = WINDOW) -> list[tuple[int, int, int]]:
    """(start, words, block) of the factors of a document of n words, from its repeated runs.

    Greedy: a factor goes on as long as the next run lies in its block. Where the block changes,
    the next factor starts at the first run that is found in the new one, so factors may overlap
    by the words of the runs over their boundary.
    """
    out: list[tuple[int, int, int]] = []
    for start, ref in sorted(hits):
        if out and out[-1][2] == ref and out[-1][0] + out[-1][1] - window + 1 == start:
            out[-1] = (out[-1][0], out[-1][1] + 1, ref)
        else:
            out.append((start, window, ref))
    return out


def factored(docs: DataFrame, make, schema: T.StructType, columns: tuple[str, ...], window: int = WINDOW, k: int = ANCHOR) -> DataFrame:
    """columns of docs and what make(words, factors) gives, a row for each row of docs; words is None for a null text."""
    rows = keyed(docs.select(*dict.fromkeys([*columns, "doc_id", "text"])))
    found = found_runs(docs, window, k)
    found = found.select("_k1", "_k2", *[F.col(c).alias(f"_{c}") for c in ("copies", "least", "most", "hits")])
    both = rows.join(found, ["_k1", "_k2"], "left").select(*columns, F.col("text").alias("_text"), "_id", "_copies", "_least", "_most", "_hits")

    def kernel(batches: Iterator):
        import pyarrow as pa

        for batch in batches:
            n = len(columns)
            texts = binaries(batch.column(n))
            own, copies, least, most = (batch.column(n + i).to_pylist() for i in (1, 2, 3, 4))
            hits, made = batch.column(n + 5), []
            for i, t in enumerate(texts):
                words, factors = None if t is None else t.split(), []
                if words and copies[i] is not None:
                    if copies[i] > 1:
                        factors = [(0, len(words), most[i] if own[i] == least[i] else least[i])] if len(words) >= window else []
                    else:
                        x = hits[i].values
                        factors = parse(len(words), list(zip(x.field("start").to_pylist(), x.field("ref").to_pylist(), strict=True)), window)
                made.append(make(words, factors))
            out = [pa.array([m[j] for m in made], arrow_type(f.dataType)) for j, f in enumerate(schema.fields)]
            yield pa.RecordBatch.from_arrays([*batch.columns[:n], *out], [*columns, *schema.names])

    return both.mapInArrow(kernel, T.StructType([*[docs.schema[c] for c in columns], *schema.fields]))


def arrow_type(kind: T.DataType):
    from pyspark.sql.pandas.types import to_arrow_type

    return to_arrow_type(kind)


def spans(factors: list[tuple[int, int, int]]) -> list[tuple[int, int]]:
    """Disjoint (start, end) of the words that factors cover."""
    out: list[tuple[int, int]] = []
    for start, n, _ in factors:
        if out and start <= out[-1][1]:
            out[-1] = (out[-1][0], max(out[-1][1], start + n))
        else:
            out.append((start, start + n))
    return out


def kept_words(words: list[bytes], factors: list[tuple[int, int, int]]) -> list[bytes]:
    out, at = [], 0
    for start, end in spans(factors):
        out += words[at:start]
        at = end
    return out + words[at:]


FACTORS = T.ArrayType(T.StructType([T.StructField("start", T.LongType()), T.StructField("n_words", T.LongType()), T.StructField("block", T.LongType())]))


def duplicate_factors(docs: DataFrame, window: int = WINDOW) -> DataFrame:
    """(doc_id, factors): the long factors of each row's parse, with start and length in words and the doc_id of the block.

    Words are runs of bytes other than space and \\x09-\\x0D. Null, empty and short texts have no
    factor. A row repeated as a whole is a duplicate of its other copy; a text that repeats a run
    inside itself is its own block. Null ids stay; other columns are not read.
    """
    make = lambda words, factors: ([{"start": s, "n_words": n, "block": b if b != LEAST else None} for s, n, b in factors],)
    return factored(docs, make, T.StructType([T.StructField("factors", FACTORS)]), ("doc_id",), window)


def digests(docs: DataFrame, window: int = WINDOW) -> DataFrame:
    """(doc_id, n_words, n_removed, kept_sha256) for each row of docs; a null text has no words."""
    import hashlib

    def make(words, factors):
        words = words or []
        kept = kept_words(words, factors)
        return len(words), len(words) - len(kept), hashlib.sha256(b" ".join(kept)).hexdigest()

    schema = T.StructType([T.StructField("n_words", T.LongType()), T.StructField("n_removed", T.LongType()), T.StructField("kept_sha256", T.StringType())])
    return factored(docs, make, schema, ("doc_id",), window)


def without_duplicates(docs: DataFrame, window: int = WINDOW) -> DataFrame:
    """docs with the covered words cut from text; texts without any keep their blanks, the words that are left of others are joined by a space.

    n_chars, where there is such a column, is counted anew for texts that were cut. Rows of
    which no word is left go.
    """

    def make(words, factors):
        return (None,) if not factors else (b" ".join(kept_words(words, factors)).decode(),)

    names = docs.columns
    cut = factored(docs, make, T.StructType([T.StructField("_cut", T.StringType())]), tuple(names), window)
    out = cut.where("_cut is null or _cut <> ''").withColumn("text", F.coalesce("_cut", "text"))
    if "n_chars" in names:
        out = out.withColumn("n_chars", F.when(F.col("_cut").isNull(), F.col("n_chars")).otherwise(F.length("_cut").cast(docs.schema["n_chars"].dataType)))
    return out.select(*names)
