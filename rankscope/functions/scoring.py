"""Ranking functions: a score column for each, larger being better unless said otherwise. Any Column can be a score."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

Desirable = list[tuple[str, str, float]]  # attribute, "asc" (small is better) or "desc", weight


def with_score(df: DataFrame, ranker: Column) -> DataFrame:
    """D with a double score; rows whose score is null cannot be ranked and go."""
    return df.withColumn("score", ranker.cast("double")).where("score is not null")


def by_attribute(name: str, desc: bool = True) -> Column:
    return F.col(name).cast("double") if desc else -F.col(name).cast("double")


def weighted_sum(weights: dict[str, float]) -> Column:
    out = F.lit(0.0)
    for name, w in weights.items():
        out = out + F.lit(float(w)) * F.col(name).cast("double")
    return out


def by_ordinal(name: str, order: list[str]) -> Column:
    """Score of an ordinal attribute: the place of its value in order, first is best."""
    table = F.create_map(*[F.lit(x) for i, v in enumerate(order) for x in (v, float(len(order) - i))])
    return table[F.col(name)]


def extremes(df: DataFrame, names: list[str]) -> DataFrame:
    """One row: the least and the largest value of each attribute in the filtered set."""
    return df.agg(*[f(F.col(n).cast("double")).alias(f"_{p}_{n}") for n in names for p, f in (("lo", F.min), ("hi", F.max))])


def components(desirable: Desirable) -> list[Column]:
    """For each desirable attribute, 1 at the best value of the set down to 0 at the worst; 1 where all are equal, 0 where it is missing."""
    out = []
    for name, way, w in desirable:
        v, lo, hi = F.col(name).cast("double"), F.col(f"_lo_{name}"), F.col(f"_hi_{name}")
        best = lo if way == "asc" else hi
        part = F.when(v.isNull(), 0.0).when(hi == lo, 1.0).otherwise(1 - F.abs(v - best) / (hi - lo))
        out.append(F.lit(float(w)) * part)
    return out


def attribute_rank(df: DataFrame, desirable: Desirable) -> DataFrame:
    """D with the sum of the components as score, normalised by the extremes of D itself: one aggregate of one row, broadcast."""
    names = [n for n, _, _ in desirable]
    joined = df.join(F.broadcast(extremes(df, names)))
    total = F.lit(0.0)
    for c in components(desirable):
        total = total + c
    return joined.withColumn("score", total).select(*df.columns, "score")


def attribute_distance(df: DataFrame, desirable: Desirable) -> DataFrame:
    """The literal wording: the sum of distances to the best values, smaller being better; returned as its negative."""
    total = F.lit(0.0)
    for name, way, w in desirable:
        v, lo, hi = F.col(name).cast("double"), F.col(f"_lo_{name}"), F.col(f"_hi_{name}")
        total = total + F.lit(float(w)) * F.when(v.isNull(), 1.0).when(hi == lo, 0.0).otherwise(F.abs(v - (lo if way == "asc" else hi)) / (hi - lo))
    return df.join(F.broadcast(extremes(df, [n for n, _, _ in desirable]))).withColumn("score", -total).select(*df.columns, "score")


def planar(x: Column, y: Column, at: tuple[float, float]) -> Column:
    return F.sqrt((x - at[0]) * (x - at[0]) + (y - at[1]) * (y - at[1]))


def haversine(lat: Column, lon: Column, at: tuple[float, float], radius: float = 6371.0) -> Column:
    p, q = F.radians(lat), F.radians(F.lit(at[0]))
    h = F.pow(F.sin((p - q) / 2), 2) + F.cos(p) * F.cos(q) * F.pow(F.sin(F.radians(lon - at[1]) / 2), 2)
    return 2 * radius * F.asin(F.sqrt(h))


def geo_rank(df: DataFrame, desirable: Desirable, distance: Column, scale: float = 100.0) -> DataFrame:
    """attribute_rank over one plus the distance in units of scale."""
    return attribute_rank(df, desirable).withColumn("score", F.col("score") / (1 + distance / scale))


def inverse_distance_income(income: str, distance: Column) -> Column:
    return F.col(income).cast("double") / (1 + distance)


def within_radius(df: DataFrame, x: str, y: str, at: tuple[float, float], r: float) -> DataFrame:
    """A box that the scan can prune by, then the exact distance."""
    box = F.col(x).between(at[0] - r, at[0] + r) & F.col(y).between(at[1] - r, at[1] + r)
    return df.where(box & (planar(F.col(x), F.col(y), at) <= r))


def cosine_to(column: str, vector: list[float]) -> Column:
    """Similarity of an array column to a given vector, as array expressions."""
    v = F.array(*[F.lit(float(x)) for x in vector])
    dot = lambda a, b: F.aggregate(F.zip_with(a, b, lambda p, q: p.cast("double") * q.cast("double")), F.lit(0.0), lambda s, x: s + x)
    return dot(F.col(column), v) / F.sqrt(dot(F.col(column), F.col(column)) * dot(v, v))
