"""What the findings of the round showed, each on a small input."""

import math
import random

import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from conftest import DATA, same
from rankscope import pipeline
from rankscope.functions import quantiles
from rankscope.operators import buckets, density, measures, selection, subspaces
from rankscope.plans import registry
from rankscope.plans.staging import staged
from rankscope.streaming import events


def test_depth_cuts_are_exact_on_many_rows(spark):
    n = 3_000_017
    df = spark.range(n).select(F.pmod(F.col("id") * 7919, F.lit(n)).cast("double").alias("v"))
    d = buckets.attr_domains(df, {"v": "ordered"}, mode="depth")[0]
    assert list(d.bounds) == [float(math.ceil(i * n / 5) - 1) for i in range(1, 5)]


def test_quantiles_with_a_poor_sketch_copies_and_gaps(spark):
    values = [None, float("nan"), *[float(i % 37) for i in range(1000)], *[-5.0] * 700, 1e9]
    df = spark.createDataFrame([(v, None) for v in values], "v double, w double")
    kept = sorted(v for v in values if v is not None and v == v)
    want = [kept[max(1, math.ceil(i * len(kept) / 100)) - 1] for i in range(101)]
    for accuracy in (10, 100_000):
        got = quantiles.exact_quantiles(df, ["v", "w"], 100, accuracy=accuracy)
        assert got == {"v": want, "w": []}


@pytest.mark.parametrize("name", ["targets", "op_recursion", "udtf_intervals", "udtf_explain_cluster"])
def test_made_up_rows_come_from_a_given_table(spark, duck, name):
    df = entry.queries()[name](spark, DATA)
    assert any(f.endswith(".parquet") for f in df.inputFiles())
    same(df, duck.sql(entry.oracle_sql()[name]))


@pytest.mark.parametrize("name", ["subspaces_k2", "subspaces_k3", "clusters_study", "select_score"])
def test_reads_the_tables_though_another_query_has_run(spark, duck, monkeypatch, name):
    def nothing_held(*_):
        raise AssertionError("results of another query")

    monkeypatch.setattr(registry, "held", nothing_held)
    same(entry.queries()[name](spark, DATA), duck.sql(entry.oracle_sql()[name]))


def lists_of(spark, copies):
    """Lists of six attributes of three intervals; with copies of items many intervals share one list."""
    r = random.Random(5)
    rows = [(f"a{a}#{i}-{i}", f"a{a}", 1000 * c + x) for a in range(6) for i in range(3) for x in r.sample(range(30), 12) for c in range(copies)]
    return spark.createDataFrame(rows, "id string, attr string, item_id long")


@pytest.mark.parametrize("copies", [1, 3])
def test_maximal_search_finds_what_growth_leaves(spark, copies):
    lists = lists_of(spark, copies)
    key = lambda df: sorted((r.dim, tuple(r.ids), r.last_attr, tuple(r["items"]), r.hits) for r in df.collect())
    want = key(selection.maximal(subspaces.grow_subspaces(lists, 10, 0.55)))
    assert len(want) > 10 and max(w[0] for w in want) > 2
    assert key(subspaces.grow_subspaces(lists, 10, 0.55, engine="maximal")) == want


def test_cells_say_of_regions_what_their_items_say(spark):
    r = random.Random(3)
    rows = [(i, *[r.choice([None, 1, 2, 2, 3]) for _ in range(4)], r.random()) for i in range(400)]
    df = spark.createDataFrame(rows, "item_id long, a int, b int, c int, d int, score double")
    members = density.unit_members(df, density.equi_width(df, list("abcd"), 3))
    regions = density.dense_regions(density.dense_units(members, 0.05)).where("dim > 1")
    want = measures.purity(density.region_members(members, regions), df, key="region")
    cells = staged(density.scored_cells(members, df, measures.best_line(df)), "cells")
    inside = density.region_cells(cells, regions)
    assert inside.count() == inside.distinct().count()
    rows_of = lambda x: sorted((r.region, r.n, r.purity, r.spread) for r in x.collect())
    got = rows_of(density.region_purity(cells, inside))
    assert len(got) > 5 and got == rows_of(want)


def test_sessions_of_a_stream_are_not_gathered_on_the_driver(spark, duck, monkeypatch):
    modes, drained = [], events.drained
    monkeypatch.setattr(events, "drained", lambda s, mode="append", base=None: modes.append(mode) or drained(s, mode, base))
    same(entry.queries()["stream_session"](spark, DATA), duck.sql(entry.oracle_sql()["stream_session"]))
    assert set(modes) == {"append"}


def test_own_lists_of_subspaces_by_bits_are_those_by_rows(spark):
    r = random.Random(9)
    rows = [(i, float(r.randrange(40)), r.choice([None, *range(9)]), r.randrange(7), r.choice("xyz")) for i in range(3000)]
    df = spark.createDataFrame(rows, "item_id long, score double, a int, b int, c string").repartition(3)
    run = pipeline.grid(df, {"a": "ordered", "b": "ordered", "c": "unordered"}, pipeline.Preset(0.51, 0.51, n_top=7))
    subs = staged(subspaces.pairs_of(run.tops), "pairs")
    members = subspaces.memberships(df, run.domains, run.present)
    of = lambda x: sorted((y.key, y.item_id, y.score, y.rk) for y in x.collect())
    got = of(subspaces.placed_top(df, run.domains, subs, 7))
    assert len(got) > 200 and got == of(subspaces.subspace_top(members, subs, 7))
