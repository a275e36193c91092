"""What the method costs and how good clusters are."""

from __future__ import annotations

import time

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from rankscope.operators import selection
from rankscope.pipeline import Preset, Run, grid, grow


def stage_times(spark: SparkSession, runs: list[tuple[int, int, Run]]) -> DataFrame:
    """(target_id, matches, stage, ms) of runs given as (target, matches, run)."""
    rows = [(t, n, s, float(ms)) for t, n, r in runs for s, ms in [*r.ms.items(), ("total", sum(r.ms.values()))]]
    return spark.createDataFrame(rows, "target_id int, matches long, stage string, ms double")


def summary(times: DataFrame) -> DataFrame:
    """Median, mean, least and most by stage."""
    return times.groupBy("stage").agg(F.median("ms").alias("med"), F.avg("ms").alias("avg"), F.min("ms").alias("min"), F.max("ms").alias("max"))


def completion_curve(times: DataFrame) -> DataFrame:
    """Share of targets done within each total."""
    return times.where("stage = 'total'").select("ms", F.round(F.cume_dist().over(Window.orderBy("ms")), 6).alias("share"))


def linear_fit(times: DataFrame, stage: str = "stage1") -> DataFrame:
    """Slope, intercept and r2 of a stage's time over matches."""
    return times.where(F.col("stage") == stage).agg(F.regr_slope("ms", "matches").alias("slope"), F.regr_intercept("ms", "matches").alias("intercept"), F.regr_r2("ms", "matches").alias("r2"))


def polynomial_fit(rows: DataFrame, x: str, y: str, degrees: tuple[int, ...] = (1, 2)) -> DataFrame:
    """(degree, r2, lead): least squares of y over x by degree, from the few points of a sweep; lead is the highest coefficient."""
    points = [(float(r[x]), float(r[y])) for r in rows.select(x, y).collect()]  # one a setting
    a = np.array(points or [(0.0, 0.0)])
    out = []
    for d in degrees:
        c = np.polyfit(a[:, 0], a[:, 1], d) if len(points) > d else np.zeros(d + 1)
        left, whole = ((a[:, 1] - np.polyval(c, a[:, 0])) ** 2).sum(), ((a[:, 1] - a[:, 1].mean()) ** 2).sum()
        out.append((d, float(1 - left / whole) if whole else 1.0, float(c[0])))
    return rows.sparkSession.createDataFrame(out, "degree int, r2 double, lead double")


def selection_times(run: Run, clusters: DataFrame) -> DataFrame:
    """(way, clusters, picked, iterations, ms) of each way to choose among clusters."""
    out, n = [], clusters.count()
    for way in ("score", "disjoint", "diverse"):
        began, turns = time.perf_counter(), 0
        if way == "diverse":
            picked, turns = selection.select_diverse(clusters, run.domains)
        else:
            picked = selection.select_by_score(clusters) if way == "score" else selection.select_disjoint(clusters)
        m = picked.count()
        out.append((way, n, m, m if way == "disjoint" else turns, 1000 * (time.perf_counter() - began)))
    return clusters.sparkSession.createDataFrame(out, "way string, clusters long, picked long, iterations int, ms double")


def stage_counts(run: Run) -> DataFrame:
    """(stage, level, n): buckets, intervals by width, subspaces by dimension; free of any machine."""
    spark = run.present.sparkSession
    cells = spark.createDataFrame([("buckets", 1, sum(len(d.buckets) for d in run.domains))], "stage string, level int, n long")
    widths = run.present.groupBy((F.col("hi") - F.col("lo") + 1).alias("level")).agg(F.count("*").alias("n")).select(F.lit("intervals").alias("stage"), "level", "n")
    out = cells.unionByName(widths)
    return out if run.subs is None else out.unionByName(run.subs.groupBy(F.col("dim").alias("level")).agg(F.count("*").alias("n")).select(F.lit("subspaces").alias("stage"), "level", "n"))


def threshold_sweep(df: DataFrame, kinds: dict[str, str], which: str, values: tuple[float, ...] = (0.51, 0.6, 0.7, 0.8, 0.9, 1.0), base: Preset | None = None, max_dim: int | None = None) -> DataFrame:
    """(theta, intervals, subspaces): counts as one threshold moves. Lists are built once."""
    from rankscope.operators import intervals, subspaces

    base = base or Preset(0.51, 0.51)
    run = grid(df, kinds, base)
    spark = df.sparkSession
    rows = []
    for v in values:
        if which == "theta_dom":
            from rankscope.plans.staging import staged

            tops = intervals.span_lists(run.lists, run.domains, base.n_top)
            present = staged(intervals.expand_intervals(run.spans, intervals.splits(tops, v, base.n_top)), "present")
            lists = staged(intervals.interval_lists(tops, present), "tops")
            subs = subspaces.grow_subspaces(lists, base.n_top, base.theta_q, max_dim)
            rows.append((v, present.count(), subs.where("dim > 1").count()))
        else:
            subs = subspaces.grow_subspaces(run.tops, base.n_top, v, max_dim)
            rows.append((v, run.present.count(), subs.where("dim > 1").count()))
    return spark.createDataFrame(rows, "theta double, intervals long, subspaces long")


def dimension_sweep(df: DataFrame, kinds: dict[str, str], preset: Preset, counts: tuple[int, ...] = (3, 5, 8, 11, 14, 17)) -> DataFrame:
    """(dims, intervals, subspaces, ms): stage 3 as attributes are added in their order."""
    rows = []
    names = list(kinds)
    for c in counts:
        run = grow(grid(df, {k: kinds[k] for k in names[:c]}, preset), df)
        rows.append((c, run.present.count(), run.subs.where("dim > 1").count(), run.ms["stage3"]))
    return df.sparkSession.createDataFrame(rows, "dims int, intervals long, subspaces long, ms double")


def best_line(df: DataFrame, top: float = 0.1) -> float:
    """The least score of the best tenth of D; no score where D is empty."""
    least = df.select("score").orderBy(F.desc("score")).limit(max(1, int(df.count() * top))).agg(F.min("score")).first()[0]
    return float("inf") if least is None else least


def purity(items: DataFrame, df: DataFrame, key: str = "cluster_id", top: float = 0.1, line: float | None = None) -> DataFrame:
    """By cluster: items, the share of them in the best tenth of D, and the spread of their scores. line is best_line where it is known."""
    line = best_line(df, top) if line is None else line
    rows = items.select(key, "item_id").distinct().join(df.select("item_id", "score"), "item_id")
    return rows.groupBy(key).agg(F.count("*").alias("n"), F.round(F.avg((F.col("score") >= line).cast("double")), 6).alias("purity"), F.round(F.max("score") - F.min("score"), 6).alias("spread"))


def redundancy(items: DataFrame, key: str = "cluster_id") -> DataFrame:
    """(a, b, jaccard) of clusters that share items, counted over items."""
    one = items.select(F.col(key).alias("a"), "item_id").distinct()
    sizes = one.groupBy("a").agg(F.count("*").alias("n"))
    both = one.join(one.withColumnRenamed("a", "b"), "item_id").where("a < b").groupBy("a", "b").agg(F.count("*").alias("m"))
    joined = both.join(sizes, "a").join(sizes.select(F.col("a").alias("b"), F.col("n").alias("k")), "b")
    return joined.select("a", "b", F.round(F.col("m") / (F.col("n") + F.col("k") - F.col("m")), 6).alias("jaccard"))


def listing(parts: dict[str, DataFrame], depth: int = 10) -> DataFrame:
    """(place, method, label, dim, items): the leading clusters of each method side by side; parts have label, dim, items and lead, by which they fall."""
    out = None
    for name, rows in parts.items():
        best = rows.orderBy(F.desc("lead"), "label").limit(depth)
        one = best.select(F.row_number().over(Window.orderBy(F.desc("lead"), "label")).alias("place"), F.lit(name).alias("method"), "label", "dim", F.col("items").cast("long").alias("items"))
        out = one if out is None else out.unionByName(one)
    return out


def coverage(items: DataFrame, df: DataFrame) -> DataFrame:
    """One row: items of D in any cluster, and their share."""
    got = items.select("item_id").distinct().join(df.select("item_id"), "item_id", "left_semi").agg(F.count("*").alias("covered"))
    return got.join(df.agg(F.count("*").alias("total"))).select("covered", F.round(F.col("covered") / F.col("total"), 6).alias("share"))
