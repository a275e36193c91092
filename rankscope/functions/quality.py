"""Agreement of a subspace with its intervals, and when and how to measure it."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

OVERLAP, SCORE_MASS, NDCG_MEAN = "overlap", "score_mass", "ndcg_mean"
LOG2_RANK, LOG2_RANK_PLUS_1 = "log2_rank", "log2_rank_plus_1"


def check_threshold(theta: float, name: str = "theta") -> float:
    """A dominance or quality threshold lies over a half and is at most one."""
    if not 0.5 < theta <= 1:
        raise ValueError(f"{name} must be in (0.5, 1], not {theta}")
    return theta


def need(theta: float, n: int) -> int:
    """The least whole number of items whose share of n reaches theta."""
    return math.ceil(theta * n - 1e-9)


def first_sum(scores: Column, n: int) -> Column:
    """Sum of the n first of a falling array."""
    return F.aggregate(F.slice(scores, 1, n), F.lit(0.0), lambda s, x: s + x)


def score_mass(own: Column, union: Column, n: int) -> Column:
    """Score of a subspace's n best items over that of its intervals' n best; nothing over nothing is 1."""
    below = first_sum(union, n)
    return F.when(below == 0, 1.0).otherwise(first_sum(own, n) / below)


def discount(rank: Column, kind: str = LOG2_RANK) -> Column:
    """What divides the gain at a rank: 1 at ranks 1 and 2 and log2 of the rank then, or log2 of the next rank."""
    return F.greatest(F.lit(1.0), F.log2(rank.cast("double"))) if kind == LOG2_RANK else F.log2(rank.cast("double") + 1)


def running(gains: Column, n: int, kind: str) -> Column:
    """Discounted cumulated gain at each of the first n cutoffs."""
    kept = F.slice(gains, 1, n)
    parts = F.transform(kept, lambda x, i: x / discount(i + 1, kind))
    start = F.struct(F.lit(0.0).alias("sum"), F.array().cast("array<double>").alias("out"))
    step = lambda a, x: F.struct((a["sum"] + x).alias("sum"), F.concat(a["out"], F.array(a["sum"] + x)).alias("out"))
    return F.aggregate(parts, start, step)["out"]


def ndcg_at(own: Column, union: Column, n: int, kind: str = LOG2_RANK) -> Column:
    """Normalised gain at every cutoff up to n or the size of the union, own being filled up with zeros."""
    full = F.slice(union, 1, n)
    padded = F.concat(F.slice(own, 1, n), F.array_repeat(F.lit(0.0), F.greatest(F.size(full) - F.size(F.slice(own, 1, n)), F.lit(0))))
    return F.zip_with(running(F.slice(padded, 1, F.size(full)), n, kind), running(full, n, kind), lambda a, b: F.when(b == 0, 1.0).otherwise(a / b))


def ndcg_mean(own: Column, union: Column, n: int, kind: str = LOG2_RANK) -> Column:
    at = ndcg_at(own, union, n, kind)
    return F.when(F.size(at) == 0, 1.0).otherwise(F.aggregate(at, F.lit(0.0), lambda s, x: s + x) / F.size(at))


def is_applicable(df: DataFrame, max_tie: float = 0.30) -> DataFrame:
    """One row: how large a share of D has the top score, and whether clusters can still be told apart."""
    best = df.agg(F.max("score").alias("best"))
    n = df.join(F.broadcast(best)).agg(F.count("*").alias("n"), F.count_if(F.col("score") == F.col("best")).alias("tied"))
    share = F.when(F.col("n") == 0, 1.0).otherwise(F.col("tied") / F.col("n"))
    return n.select("n", "tied", F.round(share, 6).alias("share"), (share <= max_tie).alias("applicable"))


def top_score_blocks(df: DataFrame, n: int = 100, size: int = 10) -> DataFrame:
    """Mean score of each block of ten among the n best."""
    top = df.orderBy(F.desc("score"), "item_id").limit(n).select("score")
    from pyspark.sql import Window

    ranked = top.withColumn("rk", F.row_number().over(Window.orderBy(F.desc("score"))))  # n rows
    return ranked.groupBy(F.floor((F.col("rk") - 1) / size).cast("int").alias("block")).agg(F.avg("score").alias("mean"), F.max("score").alias("high"), F.min("score").alias("low"))


def recommend_measure(df: DataFrame, n: int = 100) -> DataFrame:
    """One row: the measure that fits the shape of the n best scores, with its evidence.

    Flat scores, or a few heads over a flat tail, call for counting; scores that keep falling for
    a measure of score and rank; other decays for one of score.
    """
    top = df.orderBy(F.desc("score"), "item_id").limit(n).select("score")
    arr = top.agg(F.reverse(F.array_sort(F.collect_list("score"))).alias("s"))  # n values
    mean = lambda lo: F.aggregate(F.slice("s", lo, 10), F.lit(0.0), lambda a, x: a + x) / F.size(F.slice("s", lo, 10))
    blocks = n // 10
    arr = arr.withColumn("m", F.array(*[mean(10 * i + 1) for i in range(blocks)])).where(F.size("s") >= n)
    drop = (F.element_at("m", 1) - F.element_at("m", -1)) / F.abs(F.element_at("m", 1))
    heads = F.size(F.filter("s", lambda x: x >= (F.element_at("s", 1) + F.element_at("s", -1)) / 2))
    falls = F.size(F.filter(F.zip_with(F.slice("m", 1, blocks - 1), F.slice("m", 2, blocks - 1), lambda a, b: (a - b) / F.abs(a)), lambda x: x >= 0.02))
    measure = F.when(drop < 0.1, OVERLAP).when(heads < n / 10, OVERLAP).when(falls >= 3, NDCG_MEAN).otherwise(SCORE_MASS)
    return arr.select(measure.alias("measure"), F.round(drop, 6).alias("drop_share"), heads.cast("long").alias("heads"), falls.cast("long").alias("falls"))
