"""Stage 4: clusters, and which of them to show."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from rankscope.operators.buckets import Domain
from rankscope.operators.subspaces import met
from rankscope.plans.staging import staged


def maximal(subs: DataFrame) -> DataFrame:
    """Subspaces that no subspace one larger includes; by closure a larger one still cannot include them alone."""
    keyed = subs.withColumn("key", F.array_join("ids", "&"))
    big = keyed.where("dim > 1").select("ids", F.explode(F.sequence(F.lit(0), F.size("ids") - 1)).alias("drop"))
    covered = big.select(F.array_join(F.filter("ids", lambda x, i: i != F.col("drop")), "&").alias("key")).distinct()
    return keyed.join(covered, "key", "left_anti").drop("key")


def labels(domains: list[Domain], subs: DataFrame) -> DataFrame:
    """(id, text): readable predicates of single intervals, for every span of the domains."""
    rows = []
    for d in domains:
        for lo in range(len(d.buckets)):
            for hi in range(lo, len(d.buckets) if d.ordered else lo + 1):
                a, b = d.buckets[lo].low, d.buckets[hi].high
                rows.append((f"{d.attr}#{lo}-{hi}", f"{d.attr} = {a}" if a == b else f"{d.attr} in [{a}, {b}]"))
    return subs.sparkSession.createDataFrame(rows, "id string, text string")


def with_labels(subs: DataFrame, domains: list[Domain]) -> DataFrame:
    """subs with cluster_id and a label of all their predicates."""
    keyed = subs.withColumn("cluster_id", F.array_join("ids", "&"))
    parts = keyed.select("cluster_id", F.posexplode("ids").alias("i", "id")).join(F.broadcast(labels(domains, subs)), "id")
    text = parts.groupBy("cluster_id").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("i", "text"))), lambda s: s["text"]), " and ").alias("label"))
    return keyed.join(text, "cluster_id")


def best_ten(clusters: DataFrame, lists: DataFrame, depth: int = 10) -> DataFrame:
    """clusters with top10_score, the sum of their depth best item scores."""
    scores = lists.select("item_id", "score").distinct()
    rows = clusters.select("cluster_id", F.explode("items").alias("item_id")).join(scores, "item_id")
    best = rows.groupBy("cluster_id").agg(F.slice(F.reverse(F.array_sort(F.collect_list("score"))), 1, depth).alias("s"))
    total = best.select("cluster_id", F.round(F.aggregate("s", F.lit(0.0), lambda a, x: a + x), 4).alias("top10_score"))
    return clusters.join(total, "cluster_id", "left").fillna(0.0, ["top10_score"])


def select_by_score(clusters: DataFrame, max_clusters: int = 10) -> DataFrame:
    """The clusters of the largest totals; ties go to more dimensions, then to the label."""
    best = clusters.orderBy(F.desc("top10_score"), F.desc("dim"), "label").limit(max_clusters)
    return best.withColumn("pick", F.row_number().over(Window.orderBy(F.desc("top10_score"), F.desc("dim"), "label")))


def select_disjoint(clusters: DataFrame, max_clusters: int = 10) -> DataFrame:
    """Greedy: the best cluster, then again and again the one whose items overlap least with those chosen; at most max_clusters rounds."""
    left = staged(clusters.withColumn("worst", F.lit(0.0)), "left")
    chosen = None
    for i in range(max_clusters):
        one = staged(left.orderBy(F.round("worst", 9), F.desc("top10_score"), F.desc("dim"), "label").limit(1).withColumn("pick", F.lit(i + 1)), "pick")
        if one.isEmpty():
            break
        chosen = one if chosen is None else chosen.unionByName(one)
        other = F.broadcast(one.select(F.col("cluster_id").alias("own"), F.col("items").alias("theirs")))
        share = F.size(F.array_intersect("items", "theirs")) / F.greatest(F.lit(1), F.size(F.array_union("items", "theirs")))
        left = staged(left.join(other).where("cluster_id <> own").withColumn("worst", F.greatest("worst", share)).drop("own", "theirs"), "left")
    return clusters.withColumns({"worst": F.lit(0.0), "pick": F.lit(0)}).limit(0) if chosen is None else chosen


def describe_vectors(clusters: DataFrame, domains: list[Domain], name_w: float = 1.0, range_w: float = 0.5) -> DataFrame:
    """clusters with a feature vector of their descriptions: for each ordered attribute its presence and scaled range, for the others one number a value."""
    from pyspark.ml.functions import array_to_vector

    parts = []
    named = lambda a: lambda x: F.split_part(x, F.lit("#"), F.lit(1)) == a
    for d in domains:
        own = F.try_element_at(F.filter("ids", named(d.attr)), F.lit(1))
        ends = F.split(F.split_part(own, F.lit("#"), F.lit(2)), "-")
        lo, hi = F.try_element_at(ends, F.lit(1)).cast("double"), F.try_element_at(ends, F.lit(2)).cast("double")
        if d.ordered:
            m = max(len(d.buckets) - 1, 1)
            parts += [F.when(own.isNull(), 0.0).otherwise(name_w), range_w * F.coalesce(lo / m, F.lit(0.5)), range_w * F.coalesce(hi / m, F.lit(0.5))]
        else:
            parts += [F.when(lo == i, name_w).otherwise(0.0) for i in range(len(d.buckets))]
    return clusters.withColumn("features", array_to_vector(F.array(*parts)))


def select_diverse(clusters: DataFrame, domains: list[Domain], max_clusters: int = 10, seed: int = 42) -> tuple[DataFrame, int]:
    """One cluster from each group of similar descriptions, and the iterations that took. With no more clusters than groups all are shown."""
    n = clusters.limit(max_clusters + 1).count()
    ranked = Window.partitionBy("meta_id").orderBy(F.desc("top10_score"), F.desc("dim"), "label")
    if n <= max_clusters:
        return clusters.withColumn("meta_id", F.row_number().over(Window.orderBy("label")) - 1).withColumn("pick", F.lit(1)), 0
    from pyspark.ml.clustering import KMeans

    vectors = staged(describe_vectors(clusters, domains).drop("features").join(describe_vectors(clusters, domains).select("cluster_id", "features"), "cluster_id"), "vectors")
    model = KMeans(k=max_clusters, seed=seed, maxIter=20, featuresCol="features", predictionCol="meta_id").fit(vectors)
    picked = model.transform(vectors).drop("features").withColumn("pick", F.row_number().over(ranked)).where("pick = 1")
    return picked, int(model.summary.numIter)


def more_clusters(clusters: DataFrame, shown: DataFrame, page: int = 1, size: int = 10) -> DataFrame:
    """The page-th further page of clusters not shown, by total."""
    rest = clusters.join(shown.select("cluster_id"), "cluster_id", "left_anti")
    w = Window.orderBy(F.desc("top10_score"), F.desc("dim"), "label")
    return rest.orderBy(F.desc("top10_score"), F.desc("dim"), "label").limit(page * size).withColumn("place", F.row_number().over(w)).where(F.col("place") > (page - 1) * size)


def cluster_items(df: DataFrame, clusters: DataFrame, members: DataFrame) -> DataFrame:
    """(cluster_id, item_id, score): full contents of clusters from D."""
    return met(members, clusters, "cluster_id").join(df.select("item_id"), "item_id", "left_semi").select("cluster_id", "item_id", "score")
