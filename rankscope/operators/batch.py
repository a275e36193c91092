"""The method for many targets at once: one pass over the items for all of them.

A row carries the targets it matches, so extremes, domains and best-N lists are grouped by target
and come from one scan of D and a few of its matches, whatever the number of targets. What is joined to the rows is one
row a target. The lists hold at most attributes x buckets x N rows and ties a target; stages 2 and
3 of a target are one task over them, with items as bits, so that intersections are single
operations. Tasks of different targets run side by side, and each reports its own time.
"""

from __future__ import annotations

import itertools
import time
from dataclasses import dataclass

from pyspark import cloudpickle
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

import rankscope
from rankscope.functions.quality import check_threshold, need
from rankscope.operators.buckets import MAX_VALUES
from rankscope.operators.top import top_n
from rankscope.plans.staging import staged
from rankscope.sources.catalog import ORDERED, UNORDERED
from rankscope.sources.targets import RANKED, Target, attribute_values, predicate

# Kernels travel with the task, so executors need no copy of this package.
cloudpickle.register_pickle_by_value(rankscope)

#: Buckets a slot number leaves room for; unordered attributes may have as many values.
SLOTS = MAX_VALUES


def matched(df: DataFrame, chosen: list[Target], values: dict[str, list]) -> DataFrame:
    """df with target_id, a row for each target that an item matches."""
    hits = [f"case when {predicate(t, values)} then {t.target_id} end" for t in chosen]
    return df.withColumn("target_id", F.explode(F.expr(f"array_compact(array({', '.join(hits) or 'cast(null as int)'}))")))


def target_stats(rows: DataFrame, kinds: dict[str, str], max_bins: int) -> DataFrame:
    """A row a target: matches, extremes of ordered and ranking attributes, and of attributes with at most max_bins values these values."""
    ordered = [a for a, k in kinds.items() if k == ORDERED]
    ends = [f(F.col(a).cast("double")).alias(f"{p}_{a}") for a in dict.fromkeys([*ordered, *RANKED]) for p, f in (("lo", F.min), ("hi", F.max))]
    stats = staged(rows.groupBy("target_id").agg(F.count("*").alias("matches"), *ends, *[F.approx_count_distinct(F.col(a).cast("double")).alias(f"nd_{a}") for a in ordered]), "stats")
    few = stats.select("target_id", *[(F.col(f"nd_{a}") <= 8 * max_bins).alias(f"few_{a}") for a in ordered])
    cells = F.array_compact(F.array(*[F.when(F.col(f"few_{a}") & F.col(a).isNotNull(), F.struct(F.lit(a).alias("attr"), F.col(a).cast("double").alias("v"))) for a in ordered]))
    found = rows.join(F.broadcast(few), "target_id").select("target_id", F.explode(cells).alias("x")).select("target_id", "x.attr", "x.v").distinct()
    sets = found.groupBy("target_id", "attr").agg(F.count("*").alias("n"), F.sort_array(F.collect_set("v")).alias("vs")).where(F.col("n") <= max_bins)  # at most 8 * max_bins values a group, by the estimate
    wide = sets.groupBy("target_id").pivot("attr", ordered).agg(F.first("vs"))
    return staged(stats.drop(*[f"nd_{a}" for a in ordered]).join(wide.select("target_id", *[F.col(a).alias(f"vs_{a}") for a in ordered]), "target_id", "left"), "stats")


def score_of(weights: Column) -> Column:
    """Attribute-rank of a row by its target's weights (positive: large is better), normalised by the target's extremes; in the order of RANKED."""
    total = F.lit(0.0)
    for a in RANKED:
        w, v, lo, hi = weights[a], F.col(a).cast("double"), F.col(f"lo_{a}"), F.col(f"hi_{a}")
        best = F.when(w > 0, hi).otherwise(lo)
        part = F.when(v.isNull(), 0.0).when(hi == lo, 1.0).otherwise(1 - F.abs(v - best) / (hi - lo))
        total = total + F.when(w.isNull(), 0.0).otherwise(F.abs(w) * part)
    return total


def bucket_code(attr: str, kind: str, max_bins: int, values: list[str]) -> Column:
    """Number of a row's bucket among its target's, gaps where a bin is empty; null where the attribute has one value or is missing."""
    if kind == UNORDERED:
        return F.nullif(F.array_position(F.array(*map(F.lit, values)), F.col(attr).cast("string")), F.lit(0)).cast("int") - 1
    v, lo, hi = F.col(attr).cast("double"), F.col(f"lo_{attr}"), F.col(f"hi_{attr}")
    by_value = F.array_position(F.col(f"vs_{attr}"), v).cast("int") - 1
    by_width = F.least(F.lit(max_bins - 1), F.floor((v - lo) * max_bins / (hi - lo)).cast("int"))
    return F.when(v.isNotNull() & (hi > lo), F.when(F.col(f"vs_{attr}").isNotNull(), by_value).otherwise(by_width))


@dataclass
class Lists:
    """Best-N lists of all targets, and what they cost."""

    lists: DataFrame  # target_id, attr, code, item_id, score, rk
    stats: DataFrame
    ms: float


def many_lists(df: DataFrame, kinds: dict[str, str], chosen: list[Target], n: int = 100, max_bins: int = 5, values: dict[str, list] | None = None, sample: float = 0.1) -> Lists:
    """Stage 1 of all chosen targets.

    The n-th best score of each bucket in a sample is a floor below which no list reaches: rows
    under all their floors are never unfolded. Lists are the same without the sample.
    """
    began, spark = time.perf_counter(), df.sparkSession
    values = attribute_values(df) if values is None else values
    # the predicates of all targets are evaluated once; what follows reads their matches
    narrow = ["item_id", *dict.fromkeys([*kinds, *RANKED])]
    rows = staged(matched(df, chosen, values).select("target_id", *narrow), "matched")
    stats = target_stats(rows, kinds, max_bins)
    unordered = [a for a, k in kinds.items() if k == UNORDERED]
    names = {a: [str(v) for v in values[a]] if a in values else sorted(r[0] for r in df.select(F.col(a).cast("string")).where(F.col(a).isNotNull()).distinct().limit(MAX_VALUES + 1).collect()) for a in unordered}
    if any(len(v) > MAX_VALUES for v in names.values()):
        raise ValueError(f"unordered attributes have over {MAX_VALUES} values; leave them out or group their values")
    weights = spark.createDataFrame([(t.target_id, *[next((w if way == "desc" else -w for a, way, w in t.desirable if a == r), None) for r in RANKED]) for t in chosen], "target_id int, " + ", ".join(f"{r} double" for r in RANKED))
    known = stats.join(weights.select("target_id", F.struct(*RANKED).alias("weights")), "target_id")
    codes = [bucket_code(a, k, max_bins, names.get(a, [])) + i * SLOTS for i, (a, k) in enumerate(kinds.items())]
    scored = rows.join(F.broadcast(known), "target_id").select("target_id", "item_id", score_of(F.col("weights")).alias("score"), F.array_compact(F.array(*codes)).alias("slots"))
    long = lambda d: d.select("target_id", "item_id", "score", F.explode("slots").alias("slot"))
    if sample:
        kept = F.pmod(F.xxhash64("item_id"), F.lit(1_000_003)) < int(sample * 1_000_003)
        top = top_n(long(scored.where(kept)), ["target_id", "slot"], n)
        per = top.groupBy("target_id", "slot").agg(F.count("*").alias("m"), F.min("score").alias("floor")).where(F.col("m") >= n)
        floors = per.groupBy("target_id").agg(F.map_from_entries(F.collect_list(F.struct("slot", "floor"))).alias("floors"))  # at most one entry a bucket
        above = lambda s: F.coalesce(F.col("score") >= F.col("floors")[s], F.lit(True))
        scored = scored.join(F.broadcast(floors), "target_id", "left").select("target_id", "item_id", "score", F.filter("slots", above).alias("slots")).where(F.size("slots") > 0)
    attr = F.element_at(F.array(*map(F.lit, kinds)), F.floor(F.col("slot") / SLOTS).cast("int") + 1)
    best = top_n(long(scored), ["target_id", "slot"], n)
    lists = staged(best.select("target_id", attr.alias("attr"), (F.col("slot") % SLOTS).alias("code"), "item_id", "score", "rk"), "lists")
    return Lists(lists, stats, 1000 * (time.perf_counter() - began))


def one_list(df: DataFrame, kinds: dict[str, str], n: int = 100, max_bins: int = 5) -> Lists:
    """Lists of one scored set as those of a single target, numbered 0."""
    from rankscope.operators import buckets

    began = time.perf_counter()
    domains = buckets.attr_domains(df, kinds, max_bins)
    lists = buckets.bucket_top_lists(df, domains, n).select(F.lit(0).alias("target_id"), "attr", F.col("pos").alias("code"), "item_id", "score", "rk")
    return Lists(staged(lists, "lists"), df.agg(F.lit(0).alias("target_id"), F.count("*").alias("matches")), 1000 * (time.perf_counter() - began))


def with_positions(lists: DataFrame) -> DataFrame:
    """lists with pos, the place of a bucket among those of its target that hold items, for attributes of more than one."""
    cells = lists.select("target_id", "attr", "code").distinct()
    from pyspark.sql import Window

    w = Window.partitionBy("target_id", "attr")
    placed = cells.select("*", (F.row_number().over(w.orderBy("code")) - 1).alias("pos"), F.count("*").over(w).alias("m")).where("m > 1").drop("m")
    return lists.join(placed, ["target_id", "attr", "code"]).select("target_id", "attr", "pos", "item_id", "score", "rk")


@dataclass(frozen=True)
class Setting:
    """One run of stages 2 and 3 over given lists; attrs limits the clustering attributes, without whole no interval covers a whole domain."""

    theta_dom: float = 0.51
    theta_q: float = 0.51
    attrs: tuple[str, ...] | None = None
    whole: bool = True

    @property
    def name(self) -> str:
        return f"{self.theta_dom:g}/{self.theta_q:g}/{'all' if self.attrs is None else len(self.attrs)}{'' if self.whole else '/parts'}"


def expanded(buckets: dict[str, dict[int, list[tuple[float, int]]]], kinds: dict[str, str], theta: float, n: int) -> dict[tuple[str, int, int], list[int]]:
    """Stage 2 of one target: items of the best-N list of each present interval; buckets by attribute and code."""
    least, out = need(theta, n), {}
    for attr, by_code in buckets.items():
        cells = [by_code[c] for c in sorted(by_code)]
        if len(cells) < 2:
            continue
        for i, cell in enumerate(cells):
            out[attr, i, i] = [item for _, item in cell]
        if kinds[attr] != ORDERED:
            continue
        for width in range(1, len(cells)):
            for lo in range(len(cells) - width):
                hi = lo + width
                if not any((attr, lo, cut) in out and (attr, cut + 1, hi) in out for cut in range(lo, hi)):
                    continue
                joint = sorted(((s, i, p) for p in range(lo, hi + 1) for s, i in cells[p]), key=lambda x: -x[0])
                if len(joint) > n:
                    line = joint[n - 1][0]
                    joint = list(itertools.takewhile(lambda x: x[0] >= line, joint))  # all ties of the last rank  # noqa: B023
                for cut in range(lo, hi):
                    left = sum(p <= cut for _, _, p in joint)
                    if left < least and len(joint) - left < least and (attr, lo, cut) in out and (attr, cut + 1, hi) in out:
                        out[attr, lo, hi] = [i for _, i, _ in joint]
                        break
    return out


def grown(intervals: dict[tuple[str, int, int], list[int]], theta: float, n: int, most: int) -> list[tuple[int, str, int]]:
    """Stage 3 of one target under overlap: (dim, key, hits) of all subspaces; over most of them is an error."""
    least, bit = need(theta, n), {}
    for items in intervals.values():
        for i in items:
            bit.setdefault(i, len(bit))
    ids = sorted(intervals)
    masks = [sum(1 << bit[i] for i in set(intervals[x])) for x in ids]
    names = [f"{a}#{lo}-{hi}" for a, lo, hi in ids]
    # the first interval of the next attribute
    after = [next((j for j in range(i + 1, len(ids)) if ids[j][0] != ids[i][0]), len(ids)) for i in range(len(ids))]
    out = [(1, names[i], masks[i].bit_count()) for i in range(len(ids))]
    # an interval whose partners are known: only they can extend a subspace it ends
    level = []
    for i, mask in enumerate(masks):
        partners = [j for j in range(after[i], len(ids)) if (mask & masks[j]).bit_count() >= least]
        level.append((1, names[i], mask, partners))
    while level:
        dim, key, mask, partners = level.pop()
        for k, j in enumerate(partners):
            both = mask & masks[j]
            if (hits := both.bit_count()) >= least:
                out.append((dim + 1, f"{key}&{names[j]}", hits))
                if len(out) > most:
                    raise ValueError(f"over {most} subspaces of {len(ids)} intervals; raise theta_q, leave out whole domains, or limit the attributes")
                level.append((dim + 1, f"{key}&{names[j]}", both, [p for p in partners[k + 1 :] if p >= after[j]]))
    return out


FOUND = "target_id int, setting string, kind string, dim int, key string, hits long, ms double"


def many_subspaces(found: Lists, kinds: dict[str, str], settings: list[Setting] | None = None, n: int = 100, rows: bool = True, max_rows: int = 5_000_000) -> DataFrame:
    """Stages 2 and 3 of every target under each setting: (target_id, setting, kind, dim, key, hits, ms).

    kind `interval` (dim is the width, hits the items of its list) and `subspace` are results, left
    out without rows; `stage2` and `stage3` count them (subspaces of two dimensions and more) and say how long they took.
    """
    settings = settings or [Setting()]
    for s in settings:
        check_threshold(s.theta_dom, "theta_dom")
        check_threshold(s.theta_q, "theta_q")

    def kernel(table):
        import pyarrow as pa

        target, out = table.column("target_id")[0].as_py(), []
        whole: dict[str, dict[int, list[tuple[float, int]]]] = {}
        for a, c, i, s in zip(*(table.column(x).to_pylist() for x in ("attr", "code", "item_id", "score")), strict=True):
            whole.setdefault(a, {}).setdefault(c, []).append((s, i))
        for s in settings:
            began = time.perf_counter()
            held = {a: whole[a] for a in (kinds if s.attrs is None else s.attrs) if a in whole}
            present = expanded(held, kinds, s.theta_dom, n)
            if not s.whole:
                present = {(a, lo, hi): x for (a, lo, hi), x in present.items() if hi - lo + 1 < len(held[a])}
            middle = time.perf_counter()
            try:
                subs = grown(present, s.theta_q, n, max_rows)
            except ValueError as e:
                raise ValueError(f"target {target}, setting {s.name}: {e}") from e
            end = time.perf_counter()
            out += [(target, s.name, "stage2", 0, "", len(present), 1000 * (middle - began)), (target, s.name, "stage3", 0, "", sum(d > 1 for d, _, _ in subs), 1000 * (end - middle))]
            if rows:
                out += [(target, s.name, "interval", hi - lo + 1, f"{a}#{lo}-{hi}", len(set(x)), None) for (a, lo, hi), x in present.items()]
                out += [(target, s.name, "subspace", d, k, h, None) for d, k, h in subs]
        cols = list(zip(*out, strict=True))
        types = (pa.int32(), pa.string(), pa.string(), pa.int32(), pa.string(), pa.int64(), pa.float64())
        return pa.table([pa.array(c, t) for c, t in zip(cols, types, strict=True)], names=["target_id", "setting", "kind", "dim", "key", "hits", "ms"])

    return found.lists.groupBy("target_id").applyInArrow(kernel, FOUND)


def sweep(found: Lists, kinds: dict[str, str], settings: list[Setting], n: int = 100) -> DataFrame:
    """(setting, theta_dom, theta_q, dims, intervals, subspaces, ms2, ms3): means over targets as a setting moves; dims is the number of clustering attributes."""
    spark = found.lists.sparkSession
    rows = [(s.name, s.theta_dom, s.theta_q, len(kinds) if s.attrs is None else len(s.attrs)) for s in settings]
    times = many_subspaces(found, kinds, settings, n, rows=False).groupBy("setting").pivot("kind", ["stage2", "stage3"]).agg(F.avg("hits").alias("n"), F.avg("ms").alias("ms"))
    known = spark.createDataFrame(rows, "setting string, theta_dom double, theta_q double, dims int")
    return known.join(times, "setting").select("setting", "theta_dom", "theta_q", "dims", F.round("stage2_n", 4).alias("intervals"), F.round("stage3_n", 4).alias("subspaces"), F.col("stage2_ms").alias("ms2"), F.col("stage3_ms").alias("ms3"))


def batch_times(found: Lists, results: DataFrame) -> DataFrame:
    """(target_id, matches, stage, ms): stages 2 and 3 as each target took, stage 1 as the batch took, shared out by targets."""
    n = found.stats.count()
    base = found.stats.select("target_id", "matches")
    one = base.select("target_id", "matches", F.lit("stage1").alias("stage"), F.lit(found.ms / max(n, 1)).alias("ms"))
    rest = results.where("kind in ('stage2', 'stage3')").groupBy("target_id", F.col("kind").alias("stage")).agg(F.sum("ms").alias("ms")).join(base, "target_id").select("target_id", "matches", "stage", "ms")
    each = one.unionByName(rest)
    return each.unionByName(each.groupBy("target_id", "matches").agg(F.sum("ms").alias("ms")).select("target_id", "matches", F.lit("total").alias("stage"), "ms"))


def threshold_settings(dominance: tuple[float, ...] = (0.51, 0.55, 0.6, 0.65, 0.7), quality: tuple[float, ...] = (0.51, 0.6, 0.7, 0.8, 0.9, 1.0)) -> list[Setting]:
    """Both thresholds moved one at a time from 0.51.

    Intervals over whole domains share one list, and all sets of them are subspaces: as the
    threshold of dominance makes them appear they are left out.
    """
    return [*(Setting(v, 0.51, whole=False) for v in dominance), *(Setting(0.51, v) for v in quality)]


def narrowed(found: Lists, least: int = 1107) -> Lists:
    """The lists of targets with at least so many matches; the published targets have no fewer than 1,107."""
    stats = found.stats.where(F.col("matches") >= least)
    return Lists(found.lists.join(F.broadcast(stats.select("target_id")), "target_id", "left_semi"), stats, found.ms)


def dimension_settings(kinds: dict[str, str], least: int = 3) -> list[Setting]:
    """The first 3, 4, ... clustering attributes."""
    names = tuple(kinds)
    return [Setting(attrs=names[:c]) for c in range(least, len(names) + 1)]
