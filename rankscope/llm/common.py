"""What several training-data operators share: word hashing and connected components."""

from __future__ import annotations

import numpy as np
import xxhash
from pyspark import cloudpickle
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

import rankscope
from rankscope.plans.staging import discard, shared_dir, staged  # noqa: F401

# Kernels travel with the task, so executors need no copy of this package.
cloudpickle.register_pickle_by_value(rankscope)

ODD = np.uint64(0x9E3779B97F4A7C15)
MIX = np.uint64(0xBF58476D1CE4E5B9)
#: Entries a word cache may hold before it starts again; bounds a worker's memory.
CACHE = 250_000


class WordIds(dict):
    """Word bytes -> 64-bit hash, kept as long as the cache is small."""

    def __missing__(self, word: bytes) -> int:
        if len(self) >= CACHE:
            self.clear()
        value = xxhash.xxh3_64_intdigest(word)
        if len(word) <= 64:
            self[word] = value
        return value


def hashed(words: list[bytes], ids: WordIds) -> np.ndarray:
    return np.fromiter(map(ids.__getitem__, words), np.uint64, len(words))


def scramble(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(31))) * MIX
    return x ^ (x >> np.uint64(29))


def windows(a: np.ndarray, k: int) -> np.ndarray:
    """Hash of each run of k consecutive entries of a, composed from runs of powers of two."""
    n = len(a) - k + 1
    if n <= 0:
        return a[:0]
    run, size, factor = a, 1, ODD
    out, done, bits = None, 0, k
    with np.errstate(over="ignore"):
        while True:
            if bits & 1:
                part = run[done : done + n]
                out = part if out is None else out * factor + part
                done += size
            bits >>= 1
            if not bits:
                return scramble(out)
            run = run[: len(run) - size] * factor + run[size:]
            size, factor = 2 * size, factor * factor


def within(keys: np.ndarray, x: np.ndarray) -> np.ndarray:
    """Whether each of x is one of the sorted keys."""
    if not len(keys):
        return np.zeros(len(x), bool)
    return keys[np.minimum(np.searchsorted(keys, x), len(keys) - 1)] == x


def binaries(column) -> list[bytes | None]:
    """An Arrow string column as UTF-8 bytes."""
    import pyarrow as pa

    return column.cast(pa.binary()).to_pylist()


def components(edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(node, component): the smallest node reachable over undirected links, for each node of a link.

    Each round passes the smallest label over every link and then follows labels once, so that
    long chains shorten by half; sums and joins only, no group of a node's links is ever collected.
    No link gives an empty result; null ends are ignored; repeated and self links are harmless.
    """
    one = edges.select(F.col(a).cast("long").alias("x"), F.col(b).cast("long").alias("y")).where("x is not null and y is not null and x <> y")
    both = staged(one.union(one.select("y", "x")).distinct(), "links")
    labels = staged(both.groupBy(F.col("x").alias("node")).agg(F.min("y").alias("y")).select("node", F.least("node", "y").alias("label")), "labels")
    while True:
        # labels of labels: as x -> label is itself a link, this also follows them
        passed = both.join(labels.withColumnRenamed("node", "y"), "y").groupBy(F.col("x").alias("node")).agg(F.min("label").alias("near"))
        near = staged(labels.join(passed, "node", "left").select("node", "label", F.least("label", "near").alias("near")), "near")
        step = near.select(F.col("node").alias("near"), F.col("near").alias("far"))
        moved = staged(near.join(step, "near", "left").select("node", F.least("near", "far").alias("label"), (F.least("near", "far") < F.col("label")).alias("moved")), "moved")
        discard(near, labels)
        labels = moved.select("node", "label")
        labels._staged_path = moved._staged_path
        if moved.where("moved").isEmpty():
            discard(both)
            return labels.withColumnRenamed("label", "component")


class Forest:
    """Union-find over the rows of one task."""

    def __init__(self, n: int):
        self.up = list(range(n))

    def root(self, i: int) -> int:
        while self.up[i] != i:
            self.up[i] = self.up[self.up[i]]
            i = self.up[i]
        return i

    def join(self, i: int, j: int) -> bool:
        i, j = self.root(i), self.root(j)
        if i == j:
            return False
        self.up[max(i, j)] = min(i, j)
        return True
