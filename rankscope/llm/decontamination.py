"""Benchmark decontamination by SimHash of item-sized windows.

Every run of as many words as an item has is a window. Windows without any shingle of an item
cannot reach the similarity, so only those around an item's shingles are fingerprinted. An item
under five words is one shingle of that many words and is looked up among runs of its own length. The
fingerprints of items are filed by blocks of bits with all small changes of a block, so that
every pair within the Hamming radius meets in some block; the weighted similarity of the
shingles of window and item, computed in full, then decides.
"""

from __future__ import annotations

import itertools
from collections import Counter
from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rankscope.llm.common import WordIds, binaries, hashed, scramble, windows, within

WORDS, SIMILAR = 5, 0.8
#: Hamming radius of 64-bit fingerprints and blocks of bits. At similarity 0.8 the angle is about
#: 0.476, which turns 9.7 bits with a deviation of 2.9; the radius lies over four deviations above.
RADIUS, BLOCKS = 23, 8
#: Items held by an executor at once; a larger benchmark is compared block by block.
ITEMS = 50_000
#: Letters in lower case, and ASCII punctuation as space.
FOLD = bytes(c + 32 if 65 <= c <= 90 else 32 if c < 128 and not chr(c).isalnum() else c for c in range(256))


def words_of(text: bytes, ids: WordIds) -> np.ndarray:
    return hashed(text.translate(FOLD).split(), ids)


def shingles(a: np.ndarray) -> np.ndarray:
    """Hashes of all runs of five words; a shorter text is one shingle."""
    return windows(a, WORDS) if len(a) >= WORDS else windows(a, len(a)) if len(a) else a


def weighted(a: np.ndarray, b: np.ndarray) -> float:
    """Shared over joint weight of two multisets of shingles."""
    x, y = Counter(a.tolist()), Counter(b.tolist())
    both = sum((x & y).values())
    return both / max(1, len(a) + len(b) - both)


def fingerprints(rows: np.ndarray) -> np.ndarray:
    """SimHash of each row of shingle hashes, weights being their counts."""
    bits = np.unpackbits(scramble(rows)[..., None].view(np.uint8), axis=-1)  # rows, shingles, 64
    return np.packbits(2 * bits.sum(1, dtype=np.int32) > rows.shape[1], axis=-1).view(np.uint64).ravel()


class Index:
    """Items by length, their shingles, and their fingerprints filed by blocks of bits."""

    def __init__(self, items: list[tuple[int, str]], ids: WordIds):
        self.items: dict[int, list[tuple[int, np.ndarray, int]]] = {}
        for item, text in items:
            a = words_of((text or "").encode(), ids)
            if len(a):
                s = shingles(a)
                self.items.setdefault(len(a), []).append((item, s, int(fingerprints(s[None])[0])))
        every = [s for group in self.items.values() for _, s, _ in group]
        self.known = np.unique(np.concatenate(every)) if every else np.zeros(0, np.uint64)
        self.lengths = {k: np.unique(np.concatenate([s for _, s, _ in g])) for k, g in self.items.items()}
        self.short = [k for k in self.items if k < WORDS]
        self.bits = np.zeros(1 << 20, bool)  # a quick no for most shingles
        self.bits[self.known >> np.uint64(44)] = True
        width = 64 // BLOCKS
        turns = [sum(1 << i for i in c) for r in range(RADIUS // BLOCKS + 1) for c in itertools.combinations(range(width), r)]
        self.filed: dict[tuple[int, int, int], set[int]] = {}
        for length, group in self.items.items():
            for at, (_, _, f) in enumerate(group):
                for b in range(BLOCKS):
                    value = f >> (b * width) & ((1 << width) - 1)
                    for t in turns:
                        self.filed.setdefault((length, b, value ^ t), set()).add(at)

    def near(self, length: int, f: int) -> set[int]:
        """Places of the items of a length whose fingerprint is within the radius of f."""
        width = 64 // BLOCKS
        met = set().union(*[self.filed.get((length, b, f >> (b * width) & ((1 << width) - 1)), ()) for b in range(BLOCKS)])
        return {at for at in met if (self.items[length][at][2] ^ f).bit_count() <= RADIUS}

    def matches(self, a: np.ndarray) -> list[tuple[int, int, int, float]]:
        """(item, start, words, similarity): the best window of each item that reaches the limit."""
        if not len(self.known) or not len(a):
            return []
        s = shingles(a)
        hit = np.flatnonzero(self.bits[s >> np.uint64(44)])
        hit = hit[within(self.known, s[hit])]
        best: dict[int, tuple[int, int, int, float]] = {}
        for length in self.items if len(hit) else self.short:
            group = self.items[length]
            if length < WORDS:  # one shingle of its own words, found only where it stands unchanged
                n, source = 1, windows(a, length)
                starts = np.flatnonzero(within(self.lengths[length], source))
                starts = np.sort(starts[np.unique(source[starts], return_index=True)[1]])
            else:
                n, source = length - WORDS + 1, s  # shingles in a window
                own = hit[within(self.lengths[length], s[hit])]
                if not len(own):
                    continue
                if len(a) < length:  # the whole text is the only window
                    starts, n = np.zeros(1, np.int64), len(s)
                else:
                    # the shared weight is at most the known shingles, and must be 0.8 of the joint one
                    known = np.zeros(len(s) + 1, np.int64)
                    known[own + 1] = 1
                    run = known.cumsum()
                    starts = np.unique((own[:, None] - np.arange(n)).ravel())
                    starts = starts[(starts >= 0) & (starts <= len(a) - length)]
                    starts = starts[run[starts + n] - run[starts] >= SIMILAR * n - 1e-9]
            for lo in range(0, len(starts), 4096):
                rows = source[starts[lo : lo + 4096, None] + np.arange(n)]
                for start, row, f in zip(starts[lo : lo + 4096].tolist(), rows, fingerprints(rows).tolist(), strict=True):
                    for at in self.near(length, f):
                        item, want, _ = group[at]
                        if (sim := weighted(row, want)) >= SIMILAR and (item not in best or (sim, -start) > (best[item][3], -best[item][1])):
                            best[item] = (item, start, min(length, len(a)), sim)
        return [best[k] for k in sorted(best)]


def blocks_of(benchmark: DataFrame) -> list:
    """Broadcasts of the benchmark's distinct items, at most about ITEMS each; none for an empty benchmark."""
    sc = benchmark.sparkSession.sparkContext
    wanted = benchmark.select(F.col("item_id").cast("long").alias("item_id"), "text").where("text is not null and item_id is not null").distinct()
    parts = -(-wanted.count() // ITEMS)
    part = F.pmod(F.xxhash64("item_id", "text"), F.lit(max(parts, 1)))
    return [sc.broadcast([(r.item_id, r.text) for r in wanted.where(part == i).collect()]) for i in range(parts)]


def contaminated(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """(doc_id, item_id, start, n_words, similarity): the best window of each item in each document, where the
    weighted similarity of five-word shingles is at least 0.8. Documents without such a window have no row.

    Words are runs without ASCII punctuation or space, in lower case. Null texts and items without
    words match nothing; an item under five words is one shingle. Ties go to the first window;
    repeated rows give repeated rows. A text shorter than an item is compared as a whole.
    """
    form = "doc_id long, item_id long, start long, n_words long, similarity double"
    out = docs.sparkSession.createDataFrame([], form)
    for held in blocks_of(benchmark):

        def kernel(batches: Iterator, held=held):
            import pyarrow as pa

            ids = WordIds()
            index = Index(held.value, ids)
            for batch in batches:
                rows = [(d, *m) for d, t in zip(batch.column(0).to_pylist(), binaries(batch.column(1)), strict=True) if t for m in index.matches(words_of(t, ids))]
                cols = list(zip(*rows, strict=True)) if rows else [[]] * 5
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.float64()), strict=True)], ["doc_id", "item_id", "start", "n_words", "similarity"])

        out = out.unionByName(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(kernel, form))
    return out


def without_contaminated(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """The rows of docs in which no window is similar to an item, with the columns of docs; null texts stay."""
    out, at = docs, docs.columns.index("text")
    for held in blocks_of(benchmark):

        def kernel(batches: Iterator, held=held):
            import pyarrow as pa

            ids = WordIds()
            index = Index(held.value, ids)
            for batch in batches:
                yield batch.filter(pa.array([not t or not index.matches(words_of(t, ids)) for t in binaries(batch.column(at))], pa.bool_()))

        out = out.mapInArrow(kernel, docs.schema)
    return out
