"""Presentations of a result: plain list, list in groups, clusters as a list, clusters as groups."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from rankscope.functions.quality import is_applicable
from rankscope.operators.top import top_groups, top_list

NAMES = ("top_list", "top_groups", "cluster_list", "cluster_groups")


def grouped_items(clusters: DataFrame, lists: DataFrame) -> DataFrame:
    """(pick, cluster_id, item_id, score, pos): agreed items of the chosen clusters, best first."""
    scores = lists.select("item_id", "score").distinct()
    rows = clusters.select("pick", "cluster_id", F.explode("items").alias("item_id")).join(scores, "item_id")
    w = Window.partitionBy("cluster_id").orderBy(F.desc("score"), "item_id")
    return rows.withColumn("pos", F.row_number().over(w))


def cluster_groups(clusters: DataFrame, lists: DataFrame, depth: int = 10) -> DataFrame:
    """The ten best items of each chosen cluster."""
    return grouped_items(clusters, lists).where(F.col("pos") <= depth)


def cluster_list(clusters: DataFrame, lists: DataFrame, n: int = 100, depth: int = 10, consume: bool = True) -> DataFrame:
    """Chosen clusters as one list of n distinct items: the ten best of each in turn, then one further of each a round.

    With consume an item seen before uses up its group's turn; without, the group goes on to its
    next new item.
    """
    rows = grouped_items(clusters, lists)
    if not consume:
        return flat_without_consuming(rows, n, depth)
    # block 0: the first ten by group; then rounds, in group order
    turn = rows.withColumn("round", F.when(F.col("pos") <= depth, 0).otherwise(F.col("pos") - depth))
    first = turn.withColumn("seen", F.row_number().over(Window.partitionBy("item_id").orderBy("round", "pick", "pos"))).where("seen = 1")
    best = first.orderBy("round", "pick", "pos").limit(n)
    return best.withColumn("place", F.row_number().over(Window.orderBy("round", "pick", "pos"))).select("place", "pick", "item_id", "score")


def flat_without_consuming(rows: DataFrame, n: int, depth: int) -> DataFrame:
    import pandas as pd

    def walk(pdf: pd.DataFrame) -> pd.DataFrame:
        queues = {p: list(g.sort_values("pos")[["item_id", "score"]].itertuples(index=False, name=None)) for p, g in pdf.groupby("pick")}
        seen, out, first = set(), [], True
        while len(out) < n and any(queues.values()):
            for p in sorted(queues):
                take = depth if first else 1
                while take and queues[p]:
                    item, score = queues[p].pop(0)
                    if item not in seen:
                        seen.add(item)
                        out.append((len(out) + 1, p, item, score))
                        take -= 1
            first = False
        return pd.DataFrame(out[:n], columns=["place", "pick", "item_id", "score"])

    # lists of at most N items from at most max_clusters groups
    return rows.withColumn("one", F.lit(1)).groupBy("one").applyInPandas(walk, "place int, pick int, item_id long, score double")


def with_fallback(df: DataFrame, shown: DataFrame | None, treatment: str, max_tie: float = 0.30) -> DataFrame:
    """(place, item_id, score, fallback): the treatment's list, or the plain list where clusters cannot be told apart or there are none."""
    usable = shown is not None and is_applicable(df, max_tie).first()["applicable"] and not shown.isEmpty()
    if usable and treatment.startswith("cluster"):
        place = "place" if "place" in shown.columns else F.row_number().over(Window.orderBy("pick", "pos")).alias("place")
        return shown.select(place, "item_id", "score", F.lit(False).alias("fallback"))
    plain = top_groups(df) if treatment.endswith("groups") else top_list(df)
    return plain.select(F.col("pos").alias("place"), "item_id", "score", F.lit(treatment.startswith("cluster")).alias("fallback"))


def assign_treatment(users: DataFrame, key: str = "user_id", seed: int = 7) -> DataFrame:
    """users with a treatment drawn by the hash of the user, the same for all of a user's searches."""
    return users.withColumn("treatment", F.pmod(F.xxhash64(F.lit(seed), F.col(key)), F.lit(len(NAMES))).cast("int"))
