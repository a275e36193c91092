"""The whole method: stages 1 to 4 over a filtered and scored set of items."""

from __future__ import annotations

import time
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rankscope.functions.quality import OVERLAP
from rankscope.operators import buckets, intervals, selection, subspaces
from rankscope.plans.staging import staged


@dataclass
class Preset:
    theta_q: float
    theta_dom: float
    n_top: int = 100
    max_bins: int = 5


#: Items of a list, ties of the last rank included.
MAX_LIST_ROWS = 100_000

STUDY, COMPARE, PERF = Preset(0.7, 0.51), Preset(0.51, 0.7), Preset(0.51, 0.51)


@dataclass
class Run:
    """Tables of one run, and the milliseconds and counts of its stages."""

    preset: Preset
    domains: list[buckets.Domain]
    lists: DataFrame | None = None
    spans: DataFrame | None = None
    split: DataFrame | None = None
    present: DataFrame | None = None
    tops: DataFrame | None = None
    subs: DataFrame | None = None
    ms: dict[str, float] = field(default_factory=dict)


def grid(df: DataFrame, kinds: dict[str, str], preset: Preset, **options) -> Run:
    """Stages 1 and 2. options: ties, max_list_rows (a list made longer by ties is an error), floors (a sampled fraction), salts, mode, cuts, tight_mode, short_lists, strategy, guard, drop_full_domain."""
    began = time.perf_counter()
    domains = buckets.attr_domains(df, kinds, preset.max_bins, options.get("mode", "auto"), options.get("cuts"))
    run = Run(preset, domains)
    floors = buckets.score_floors(df, domains, preset.n_top, options["floors"]) if options.get("floors") else None
    ties = options.get("ties", "competition")
    run.lists = staged(buckets.bucket_top_lists(df, domains, preset.n_top, ties, floors=floors, salts=options.get("salts", 0)), "lists")
    buckets.check_lists(run.lists, options.get("max_list_rows", MAX_LIST_ROWS))
    run.ms["stage1"] = 1000 * (time.perf_counter() - began)
    began = time.perf_counter()
    run.spans = intervals.span_table(run.lists, domains)
    tops = staged(intervals.span_lists(run.lists, domains, preset.n_top, ties), "spans")
    run.split = intervals.splits(tops, preset.theta_dom, preset.n_top, options.get("short_lists", "literal"))
    present = intervals.expand_intervals(run.spans, run.split, options.get("strategy", intervals.BY_WIDTH), options.get("tight_mode", intervals.SOME_SPLIT), options.get("guard", "mixed"))
    if options.get("drop_full_domain"):
        present = intervals.without_full_domains(present, domains)
    run.present = staged(present, "present")
    run.tops = staged(intervals.interval_lists(tops, run.present), "tops")
    run.ms["stage2"] = 1000 * (time.perf_counter() - began)
    return run


def grow(run: Run, df: DataFrame | None = None, measure: str = OVERLAP, **options) -> Run:
    """Stage 3; measures of score need D."""
    began = time.perf_counter()
    if measure == OVERLAP:
        run.subs = subspaces.grow_subspaces(run.tops, run.preset.n_top, run.preset.theta_q, **options)
    else:
        members = staged(subspaces.memberships(df, run.domains, run.present), "members")
        run.subs = subspaces.grow_scored(members, run.tops, run.preset.n_top, run.preset.theta_q, measure, **options)
    run.ms["stage3"] = 1000 * (time.perf_counter() - began)
    return run


def clusters_of_lists(lists: DataFrame, domains: list[buckets.Domain], preset: Preset, min_dim: int = 1) -> DataFrame:
    """Clusters from bucket lists alone, such as those a stream keeps; D is not read."""
    tops = staged(intervals.span_lists(lists, domains, preset.n_top), "spans")
    present = staged(intervals.expand_intervals(intervals.span_table(lists, domains), intervals.splits(tops, preset.theta_dom, preset.n_top)), "present")
    listed = staged(intervals.interval_lists(tops, present), "tops")
    subs = subspaces.grow_subspaces(listed, preset.n_top, preset.theta_q)
    return selection.with_labels(selection.maximal(subs).where(F.col("dim") >= min_dim), domains)


def ranked_clusters(df: DataFrame, kinds: dict[str, str], preset: Preset = STUDY, min_dim: int = 1, **options) -> tuple[Run, DataFrame]:
    """Clusters of D with labels and the totals of their ten best items.

    Columns: cluster_id, dim, ids, last_attr, items, hits, label, quality, top10_score.
    """
    run = grow(grid(df, kinds, preset, **{k: v for k, v in options.items() if k not in GROWTH}), **{k: v for k, v in options.items() if k in GROWTH})
    clusters = selection.with_labels(selection.maximal(run.subs).where(F.col("dim") >= min_dim), run.domains)
    clusters = clusters.withColumn("quality", F.round(F.col("hits") / preset.n_top, 6))
    return run, staged(selection.best_ten(clusters, run.tops), "clusters")


GROWTH = {"max_dim", "level1", "prune", "early_stop", "max_level_rows", "engine"}
