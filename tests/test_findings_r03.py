"""What the findings of the round showed, each on a small input."""

import collections
import itertools
import random

import numpy as np
from pyspark.sql import functions as F

import __spark_entry__ as entry
from conftest import DATA
from rankscope.operators import density, measures
from rankscope.plans import registry
from rankscope.plans.staging import staged


def grid_rows(spark, n, attrs, seed=4, copies=1):
    """Items of few values by attribute, some missing, and scores, a few of them missing."""
    r = random.Random(seed)
    rows = []
    for i in range(n):
        row = [r.choice([None, 1, 2, 2, 3, 4]) for _ in attrs]
        rows += [(i * copies + c, *row, None if i % 17 == 0 else r.random()) for c in range(copies)]
    df = spark.createDataFrame(rows, f"item_id long, {', '.join(f'{a} int' for a in attrs)}, score double")
    return df, density.unit_members(df, density.equi_width(df, list(attrs), 3))


def counted(members, least):
    """Dense units by counting every choice of units of every item."""
    count = collections.Counter(c for m in members.collect() for k in range(1, len(m.units) + 1) for c in itertools.combinations(m.units, k))
    return {u: n for u, n in count.items() if n >= least}


def test_units_are_counted_over_bits_not_by_a_row_for_each_cell_and_candidate(spark, monkeypatch):
    made, stage = [], density.staged
    monkeypatch.setattr(density, "staged", lambda df, name: made.append((name, df.columns)) or stage(df, name))
    _, members = grid_rows(spark, 900, "abcde", copies=3)
    want = counted(members, 27)
    got = density.dense_units(members, 0.01)
    assert {tuple(r.units): r.support for r in got.collect()} == want and max(map(len, want)) > 2
    assert {tuple(r.units): r.dim for r in got.collect()} == {u: len(u) for u in want}
    assert {round(r.support / 2700, 6) - r.share for r in got.collect()} == {0.0}
    assert [name for name, _ in made] == ["cells", "blocks"]


def test_units_of_many_cells_a_block_and_of_no_items(spark, monkeypatch):
    _, members = grid_rows(spark, 9000, "abcdefg")
    want = {u: n for u, n in counted(members, 90).items() if len(u) < 4}
    assert members.select("units").distinct().count() > 5000
    monkeypatch.setattr(density, "BLOCK", 128)
    got = density.dense_units(members.coalesce(1), 0.01, max_dim=3)
    assert {tuple(r.units): r.support for r in got.collect()} == want
    assert density.dense_units(members.limit(0), 0.01).collect() == []
    assert density.dense_units(members.select("item_id", F.array().cast("array<string>").alias("units")), 0.01).collect() == []


def test_candidates_come_in_order_and_in_parts():
    attrs = np.array([0, 0, 1, 1, 2])
    level = np.array([(a, b) for a, b in itertools.combinations(range(5), 2) if attrs[a] != attrs[b]], np.int16)
    held = {tuple(x) for x in level.tolist()}
    want = sorted((*a, b[1]) for a in held for b in held if a[0] == b[0] and attrs[a[1]] < attrs[b[1]])
    for most in (1, 2, 1000):
        parts = list(density.joined(level, attrs, most))
        assert [tuple(x) for p in parts for x in p.tolist()] == want and (most > 2 or len(parts) > 1)


def test_regions_are_joined_in_one_go(spark, monkeypatch):
    chain = [("a#%d" % i, "b#%d" % (i + k)) for i in range(40) for k in (0, 1)]
    rows = [(2, list(u), 5) for u in chain] + [(2, ["a#50", "b#1"], 5), (2, ["a#1", "c#1"], 5), (1, ["a#7"], 9), (1, ["a#8"], 9), (1, ["b#8"], 9)]
    units = spark.createDataFrame(rows, "dim int, units array<string>, support long")

    def nothing_staged(*_):
        raise AssertionError("a table for a round")

    monkeypatch.setattr(density, "staged", nothing_staged)
    got = {r.key: r.region for r in density.dense_regions(units).collect()}
    want = {"&".join(u): min("&".join(x) for x in chain) for u in chain}
    assert got == want | {"a#50&b#1": "a#50&b#1", "a#1&c#1": "a#1&c#1", "a#7": "a#7", "a#8": "a#7", "b#8": "b#8"}


def test_cells_of_regions_are_bits_and_cover_what_their_items_cover(spark):
    df, members = grid_rows(spark, 3000, "abcdef", copies=2)
    regions = density.dense_regions(density.dense_units(members, 0.02)).where("dim > 1 and region not like 'a#0%'")
    cells = staged(density.scored_cells(members, df, 0.9), "cells")
    inside = staged(density.region_cells(cells, regions), "inside")
    pairs = density.region_members(members, regions)
    blocks = cells.select(F.floor(F.col("cell") / density.BLOCK)).distinct().count()
    assert inside.count() <= 2 * blocks * regions.select("dim", "region").distinct().count() < pairs.count() / 20
    assert density.covered_items(cells, inside).collect()[0].covered == pairs.select("item_id").distinct().count() < df.count()
    assert density.covered_items(cells, inside.limit(0)).collect()[0].covered == 0


def test_purity_of_regions_with_missing_scores(spark):
    df, members = grid_rows(spark, 3000, "abcdef", copies=2)
    regions = density.dense_regions(density.dense_units(members, 0.02)).where("dim > 1")
    line = measures.best_line(df)
    cells = staged(density.scored_cells(members, df, line), "cells")
    rows = density.region_members(members, regions).join(df.select("item_id", "score"), "item_id").groupBy("region")
    want = rows.agg(F.count("*").alias("n"), F.round(F.count_if(F.col("score") >= line) / F.count("*"), 6).alias("purity"), F.round(F.max("score") - F.min("score"), 6).alias("spread"))
    of = lambda x: sorted((r.region, r.n, r.purity, r.spread) for r in x.collect())
    inside = density.region_cells(cells, regions)
    assert set(inside.columns) == {"region", "block", "held"}
    got = of(density.region_purity(cells, inside))
    assert len(got) > 20 and got == of(want)
    form = "cell long, units array<string>, n long, good long, high double, low double"
    few = spark.createDataFrame([(5, ["a#1", "b#1"], 3, 0, None, None), (density.BLOCK + 5, ["a#1", "b#2"], 2, 1, 7.0, 4.0), (9 * density.BLOCK, ["a#2"], 1, 1, 9.0, 9.0)], form)
    asked = spark.createDataFrame([(2, ["a#1", "b#1"], "x"), (2, ["a#1", "b#2"], "y"), (1, ["a#1"], "z"), (1, ["c#1"], "w")], "dim int, units array<string>, region string")
    assert of(density.region_purity(few, density.region_cells(few, asked))) == [("1/z", 5, 0.2, 3.0), ("2/x", 3, 0.0, None), ("2/y", 2, 0.5, 3.0)]
    assert density.region_purity(few, density.region_cells(few, asked.limit(0))).collect() == []


def test_restaurants_are_made_once_for_both_methods(spark, monkeypatch):
    made, make = [], registry.catalog.restaurants
    monkeypatch.setattr(registry.catalog, "restaurants", lambda s, d: made.append(d) or make(s, d))
    monkeypatch.setattr(registry, "_held", {})
    rows = {r.method: r for r in entry.queries()["compare_coverage"](spark, DATA).collect()}
    assert set(rows) == {"ranked", "density"} and all(0 < r.covered <= 200 for r in rows.values())
    assert {r.method for r in entry.queries()["compare_purity"](spark, DATA).collect()} == set(rows)
    assert made == [DATA]
