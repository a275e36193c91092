"""Best-N lists: by group, with ties as the competition ranking has them, and the plain list."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

COMPETITION, STRICT, DENSE = "competition", "strict", "dense"


def top_n(df: DataFrame, by: list[str], n: int, ties: str = COMPETITION, salts: int = 0) -> DataFrame:
    """The n best rows by score of each group, with rk. Competition ranking keeps all ties of the last rank.

    Spark ranks each partition before the shuffle and keeps what can be in the list. With salts,
    groups are first cut to their lists in so many parts, so that a hot group is not one task.
    """
    rank = {COMPETITION: F.rank(), STRICT: F.row_number(), DENSE: F.dense_rank()}[ties]
    order = [F.desc("score"), F.asc("item_id")] if ties == STRICT else [F.desc("score")]
    if salts and ties != DENSE:
        part = F.pmod(F.xxhash64("item_id"), F.lit(salts))
        df = df.withColumn("_salt", part).withColumn("_rk", rank.over(Window.partitionBy(*by, "_salt").orderBy(*order))).where(F.col("_rk") <= n).drop("_salt", "_rk")
    return df.withColumn("rk", rank.over(Window.partitionBy(*by).orderBy(*order))).where(F.col("rk") <= n)


def top_list(df: DataFrame, n: int = 100) -> DataFrame:
    """The plain ranked list: the n best rows, ties by id; sorts n rows a partition."""
    best = df.orderBy(F.desc("score"), F.asc("item_id")).limit(n)
    return best.withColumn("pos", F.row_number().over(Window.orderBy(F.desc("score"), F.asc("item_id"))))


def top_groups(df: DataFrame, n: int = 100, size: int = 10) -> DataFrame:
    """The plain list cut into labelled groups of ten."""
    group = F.floor((F.col("pos") - 1) / size).cast("int")
    label = F.concat_ws("-", (group * size + 1).cast("string"), ((group + 1) * size).cast("string"))
    return top_list(df, n).withColumns({"grp": group, "label": label})


def top_score_curve(df: DataFrame, n: int = 100) -> DataFrame:
    """Score at each rank of the plain list."""
    return top_list(df, n).select("pos", "score")


def top_homogeneity(df: DataFrame, names: list[str], n: int = 100) -> DataFrame:
    """For each attribute, how alike the n best are: distinct values, share of the commonest, entropy in bits."""
    top = top_list(df, n).select(*[F.col(c).cast("string").alias(c) for c in names])
    long = top.unpivot([], names, "attr", "value").where("value is not null").groupBy("attr", "value").count()
    total = Window.partitionBy("attr")
    p = F.col("count") / F.sum("count").over(total)
    return long.withColumn("p", p).groupBy("attr").agg(F.count("*").alias("n_values"), F.round(F.max("p"), 6).alias("top_share"), F.round(F.sum(-F.col("p") * F.log2("p")), 6).alias("entropy"))


def discovery_depth(df: DataFrame, name: str, n: int = 100) -> DataFrame:
    """The first position of the list at which each value of an attribute shows up."""
    return top_list(df, n).groupBy(F.col(name).cast("string").alias("value")).agg(F.min("pos").alias("first_pos"))


def interval_items(df: DataFrame, name: str, low, high) -> DataFrame:
    """Contents of a ranked interval: rows whose attribute lies in [low, high], by falling score; low equals high for a single value."""
    inside = F.col(name) == low if low == high else F.col(name).between(low, high)
    return df.where(inside).orderBy(F.desc("score"), F.asc("item_id"))


def score_histogram(df: DataFrame, width: float = 1.0, bands: int | None = None) -> DataFrame:
    """Items by band of score, and the share of each; with bands, the last takes in its upper end."""
    band = F.floor(F.col("score") / width).cast("int")
    band = F.least(band, F.lit(bands - 1)) if bands else band
    counts = df.groupBy(band.alias("band")).agg(F.count("*").alias("n"))
    return counts.join(F.broadcast(counts.agg(F.sum("n").alias("total")))).select("band", "n", F.round(F.col("n") / F.col("total"), 6).alias("share"))


