"""Measures of the user study over a log of searches."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

DEPTH = 10
#: Coefficients of the approximation of the complementary error function. Fixed values.
ERFC_P, ERFC = 0.3275911, (0.254829592, -0.284496736, 1.421413741, -1.453152027, 1.061405429)


def marked(log: DataFrame, depth: int = DEPTH) -> DataFrame:
    """log with productive and n_faves: distinct items faved directly or among the depth best of a faved group."""
    of_groups = F.flatten(F.transform("faved_groups", lambda g: F.sequence(g * depth, g * depth + depth - 1)))
    faves = F.size(F.array_union("faved_positions", of_groups))
    return log.withColumns({"n_faves": faves, "productive": (F.size("faved_positions") + F.size("faved_groups")) > 0})


def productive_share(log: DataFrame) -> DataFrame:
    m = marked(log).groupBy("treatment").agg(F.count("*").alias("searches"), F.count_if("productive").alias("productive"))
    return m.withColumn("share", F.round(F.col("productive") / F.col("searches"), 6))


def fave_rates(log: DataFrame) -> DataFrame:
    m = marked(log).groupBy("treatment").agg(F.count("*").alias("searches"), F.count_if("productive").alias("productive"), F.sum("n_faves").alias("faves"))
    return m.select("treatment", "faves", F.round(F.col("faves") / F.col("searches"), 6).alias("per_search"), F.round(F.col("faves") / F.col("productive"), 6).alias("per_productive"))


def group_fave_counts(log: DataFrame) -> DataFrame:
    """Searches with faved groups, groups faved, and which group."""
    rows = log.select("treatment", "search_id", F.explode("faved_groups").alias("grp"))
    per = rows.groupBy("treatment", "grp").agg(F.count("*").alias("faved"))
    total = rows.groupBy("treatment").agg(F.count_distinct("search_id").alias("searches_with"))
    return per.join(total, "treatment")


def two_proportion_test(a: int, n: int, b: int, m: int) -> tuple[float, float]:
    """z and the two-sided p of equal shares, pooled."""
    p = (a + b) / (n + m)
    if p in (0, 1):
        return 0.0, 1.0
    z = (a / n - b / m) / math.sqrt(p * (1 - p) * (1 / n + 1 / m))
    return z, math.erfc(abs(z) / math.sqrt(2))


def study_significance(log: DataFrame) -> DataFrame:
    """(a, b, z) for each pair of treatments, on the share of productive searches."""
    s = productive_share(log)
    l, r = s.alias("l"), s.alias("r")  # noqa: E741
    pooled = (F.col("l.productive") + F.col("r.productive")) / (F.col("l.searches") + F.col("r.searches"))
    z = (F.col("l.productive") / F.col("l.searches") - F.col("r.productive") / F.col("r.searches")) / F.sqrt(pooled * (1 - pooled) * (1 / F.col("l.searches") + 1 / F.col("r.searches")))
    return l.join(r, F.col("l.treatment") < F.col("r.treatment")).select(F.col("l.treatment").alias("a"), F.col("r.treatment").alias("b"), F.round(z, 6).alias("z"))


def erfc(x: Column) -> Column:
    """Complementary error function of x >= 0, within 1.5e-7: a polynomial in 1 / (1 + p x) with fixed coefficients."""
    t = 1 / (1 + ERFC_P * x)
    total = F.lit(0.0)
    for c in reversed(ERFC):
        total = (total + c) * t
    return total * F.exp(-x * x)


def group_significance(log: DataFrame) -> DataFrame:
    """(a, b, with_a, with_b, z, p) for each pair of treatments: the share of searches in which a group was faved, pooled, two-sided."""
    s = log.groupBy("treatment").agg(F.count("*").alias("n"), F.count_if(F.size("faved_groups") > 0).alias("k"))
    l, r = s.alias("l"), s.alias("r")  # noqa: E741
    a, b, n, m = (F.col(c).cast("double") for c in ("l.k", "r.k", "l.n", "r.n"))
    pooled = (a + b) / (n + m)
    z = F.when((pooled == 0) | (pooled == 1), 0.0).otherwise((a / n - b / m) / F.sqrt(pooled * (1 - pooled) * (1 / n + 1 / m)))
    rows = l.join(r, F.col("l.treatment") < F.col("r.treatment")).select(F.col("l.treatment").alias("a"), F.col("r.treatment").alias("b"), F.col("l.k").alias("with_a"), F.col("r.k").alias("with_b"), z.alias("z"))
    return rows.select("a", "b", "with_a", "with_b", F.round("z", 6).alias("z"), F.round(erfc(F.abs("z") / math.sqrt(2)), 5).alias("p"))


def study_cube(log: DataFrame) -> DataFrame:
    """Searches by treatment and outcome with all margins."""
    return marked(log).cube("treatment", "productive").agg(F.count("*").alias("searches"), F.sum("n_faves").alias("faves"), F.grouping_id().cast("int").alias("gid"))
