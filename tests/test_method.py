"""Worked numbers, invariants and brute force for the method itself."""

import collections
import itertools
import random

import pytest
from pyspark.sql import functions as F

from conftest import DATA
from rankscope import pipeline
from rankscope.functions import quality, scoring
from rankscope.operators import buckets, density, intervals, measures, selection, study, subspaces, top, treatments
from rankscope.pipeline import Preset
from rankscope.plans import registry
from rankscope.plans.explain import has, plan_text
from rankscope.plans.staging import staged as staged_table
from rankscope.sources import catalog, targets


def items(spark, rows, names):
    return spark.createDataFrame(rows, "item_id long, score double, " + ", ".join(f"{n} {t}" for n, t in names.items()))


def lists_of(spark, parts):
    """Lists of single intervals: name -> [(item, score)]."""
    rows = [(f"{a}#0-0", a, 0, 0, i, float(s), r + 1) for a, x in parts.items() for r, (i, s) in enumerate(sorted(x, key=lambda y: -y[1]))]
    return spark.createDataFrame(rows, "id string, attr string, lo int, hi int, item_id long, score double, rk int")


def dominance(spark, left, right, theta):
    rows = [(i, float(s), 0) for i, s in enumerate(left)] + [(100 + i, float(s), 1) for i, s in enumerate(right)]
    df = items(spark, rows, {"a": "int"})
    dom = buckets.attr_domains(df, {"a": "ordered"})
    lists = buckets.bucket_top_lists(df, dom, 10)
    split = intervals.splits(intervals.span_lists(lists, dom, 10), theta, 10)
    present = intervals.expand_intervals(intervals.span_table(lists, dom), split)
    return intervals.dominance_pairs(split, 10).first(), present.where("lo < hi").count()


@pytest.mark.parametrize(
    ("left", "right", "theta", "verdict", "joined"),
    [
        (range(200, 210), range(100, 110), 1.0, "left", 0),
        ([*range(100, 108), 300, 301], range(200, 210), 0.8, "right", 0),
        ([*range(100, 108), 300, 301], range(200, 210), 0.9, "none", 1),
        ([*range(100, 105), *range(300, 305)], [*range(90, 95), *range(310, 315)], 0.51, "none", 1),
    ],
)
def test_dominance(spark, left, right, theta, verdict, joined):
    row, n = dominance(spark, left, right, theta)
    assert row.verdict == verdict
    assert n == joined


QUALITY = [
    (1, 500.0, "B", "e1", "banker"), (2, 175.0, "B", "e2", "banker"), (3, 150.0, "C", "e1", "banker"), (9, 100.0, "B", "e1", "banker"), (13, 80.0, "B", "e1", "banker"),
    (8, 40.0, "A", "e3", "student"), (7, 35.0, "A", "e3", "clerk"), (10, 30.0, "A", "e3", "student"), (12, 20.0, "C", "e2", "student"),
]


def test_quality_numbers(spark):
    df = items(spark, QUALITY, {"age": "string", "edu": "string", "prof": "string"})
    dom = buckets.attr_domains(df, dict.fromkeys(("age", "edu", "prof"), "unordered"))
    lists = buckets.bucket_top_lists(df, dom, 3)
    tops = intervals.interval_lists(intervals.span_lists(lists, dom, 3), intervals.span_table(lists, dom).select("attr", "lo", "hi"))
    at = {(d.attr, b.code): f"{d.attr}#{b.pos}-{b.pos}" for d in dom for b in d.buckets}
    subs = subspaces.grow_subspaces(tops, 3, 2 / 3)
    got = {tuple(r.ids): r.hits for r in subs.collect()}
    assert got[(at["age", "A"], at["prof", "student"])] == 2
    three = (at["age", "B"], at["edu", "e1"], at["prof", "banker"])
    assert three not in got
    assert all(got[p] == 2 for p in itertools.combinations(three, 2))
    one = spark.createDataFrame([(3, list(three))], "dim int, ids array<string>")
    members = subspaces.memberships(df, dom, intervals.span_table(lists, dom))
    q = lambda m, k="log2_rank": subspaces.qualities(members, one, tops, 3, m, k).first().quality
    assert q("score_mass") == pytest.approx(0.824242, abs=1e-6)
    assert q("ndcg_mean") == pytest.approx(0.911352, abs=1e-6)
    assert q("ndcg_mean", "log2_rank_plus_1") == pytest.approx(0.934126, abs=1e-6)
    assert subspaces.score_mass_bound(one, tops, 3).first().bound >= 0.8242


def test_mass_fails_where_gain_passes(spark):
    df = spark.createDataFrame([([300.0], [300.0, 200.0, 150.0])], "own array<double>, joint array<double>")
    row = df.select(
        quality.score_mass(F.col("own"), F.col("joint"), 3).alias("m"),
        quality.ndcg_mean(F.col("own"), F.col("joint"), 3).alias("a"),
        quality.ndcg_mean(F.col("own"), F.col("joint"), 3, "log2_rank_plus_1").alias("b"),
    ).first()
    assert row.m == pytest.approx(0.461538, abs=1e-6)
    assert row.a == pytest.approx(0.701502, abs=1e-6)
    assert row.b == pytest.approx(0.767499, abs=1e-6)


def test_ties_and_first_scores(spark):
    df = spark.createDataFrame([(1, 10.0), (2, 9.0), (3, 9.0), (4, 8.0)], "item_id long, score double").withColumn("g", F.lit(1))
    assert sorted(r.rk for r in top.top_n(df, ["g"], 2).collect()) == [1, 2, 2]
    assert sorted(r.rk for r in top.top_n(df, ["g"], 2, salts=3).collect()) == [1, 2, 2]
    assert top.top_n(df, ["g"], 2, "strict").count() == 2
    s = spark.createDataFrame([([11.0, 10.0, 9.0], [10.0, 9.0, 9.0])], "a array<double>, b array<double>")
    assert s.select(quality.first_sum(F.col("a"), 2), quality.first_sum(F.col("b"), 2)).first() == (21.0, 19.0)


def test_two_by_two_with_one(spark):
    df = items(spark, [(1, 4.0, "a1", "b1"), (2, 3.0, "a1", "b2"), (3, 2.0, "a2", "b1"), (4, 1.0, "a2", "b2")], {"a": "string", "b": "string"})
    run = pipeline.grow(pipeline.grid(df, {"a": "unordered", "b": "unordered"}, Preset(0.51, 0.51, n_top=1)))
    assert run.subs.where("dim = 2").count() == 1
    assert run.present.where("lo < hi").count() == 0


def brute(rows, attrs, n, theta_dom, theta_q):
    """Intervals and subspaces by their definitions over all items."""
    best = lambda sel: (lambda s: {i for i, x in s if sum(y > x for _, y in s) < n})([(r[0], r[1]) for r in rows if sel(r)])
    pos = {a: sorted({r[2 + k] for r in rows}) for k, a in enumerate(attrs)}
    inside = lambda k, a, lo, hi: lambda r: pos[a][lo] <= r[2 + k] <= pos[a][hi]
    tops, present = {}, {}
    for k, a in enumerate(attrs):
        have = {(i, i) for i in range(len(pos[a]))}
        for w in range(1, len(pos[a])):
            for lo in range(len(pos[a]) - w):
                whole = best(inside(k, a, lo, lo + w))
                for cut in range(lo, lo + w):
                    if (lo, cut) in have and (cut + 1, lo + w) in have:
                        parts = best(inside(k, a, lo, cut)), best(inside(k, a, cut + 1, lo + w))
                        if all(len(p & whole) < quality.need(theta_dom, n) for p in parts):
                            have.add((lo, lo + w))
        for lo, hi in have:
            tops[f"{a}#{lo}-{hi}"] = (k, a, lo, hi, best(inside(k, a, lo, hi)))
        present[a] = have
    found = {}
    names = sorted(attrs)
    for d in range(2, len(attrs) + 1):
        for chosen in itertools.combinations(names, d):
            for ids in itertools.product(*[[i for i in tops if tops[i][1] == a] for a in chosen]):
                sub = best(lambda r, ids=ids: all(inside(*tops[i][:4])(r) for i in ids))
                agreed = set.intersection(sub, *[tops[i][4] for i in ids])
                if len(agreed) >= quality.need(theta_q, n):
                    found[ids] = len(agreed)
    return {(a, lo, hi) for a, h in present.items() for lo, hi in h}, found


@pytest.mark.parametrize("seed", [1, 2, 3])
def test_against_brute_force(spark, seed):
    r = random.Random(seed)
    attrs = ["x", "y", "z"]
    rows = [(i, float(r.randint(0, 60)), r.randint(0, 4), r.randint(0, 3), r.randint(0, 2)) for i in range(120)]
    df = items(spark, rows, dict.fromkeys(attrs, "int"))
    want, subs = brute(rows, attrs, 10, 0.7, 0.51)
    run = pipeline.grid(df, dict.fromkeys(attrs, "ordered"), Preset(0.51, 0.7, n_top=10))
    assert {tuple(x) for x in run.present.collect()} == want
    assert {tuple(x) for x in intervals.expand_intervals(run.spans, run.split, "passes").collect()} == want
    for engine in ("join", "fp", "topdown"):
        grown = subspaces.grow_subspaces(run.tops, 10, 0.51, engine=engine)
        assert {tuple(x.ids): x.hits for x in grown.where("dim > 1").collect()} == subs
    assert intervals.tight_violations(run.present, run.split).count() == 0
    assert subspaces.closure_violations(grown).count() == 0
    members = subspaces.memberships(df, run.domains, run.present)
    literal = subspaces.overlap_literal(members, grown.where("dim > 1"), run.tops, 10)
    assert {tuple(x.key.split("&")): x.hits for x in literal.collect()} == subs
    big = selection.maximal(grown)
    keys = {tuple(x.ids) for x in grown.collect()}
    assert {tuple(x.ids) for x in big.collect()} == {k for k in keys if not any(set(k) < set(o) for o in keys)}


def test_scored_measures_against_definition(spark):
    r = random.Random(5)
    rows = [(i, float(r.randint(1, 90)), r.randint(0, 3), r.randint(0, 3)) for i in range(150)]
    df = items(spark, rows, {"x": "int", "y": "int"})
    run = pipeline.grid(df, {"x": "ordered", "y": "ordered"}, Preset(0.9, 0.51, n_top=8))
    members = subspaces.memberships(df, run.domains, run.present)
    pairs = subspaces.pairs_of(run.tops)
    got = {x.key: x.quality for x in subspaces.qualities(members, pairs, run.tops, 8, "score_mass").collect()}
    bound = {x.key: x.bound for x in subspaces.score_mass_bound(pairs, run.tops, 8).collect()}
    cut = lambda i: tuple(map(int, i.split("#")[1].split("-")))
    for key, q in got.items():
        (a, b), (c, d) = map(cut, key.split("&"))
        own = sorted((s for _, s, x, y in rows if a <= x <= b and c <= y <= d), reverse=True)[:8]
        joint = sorted((s for _, s, x, y in rows if a <= x <= b or c <= y <= d), reverse=True)[:8]
        assert q == pytest.approx(sum(own) / sum(joint))
        assert q <= bound[key] + 1e-9
    grown = subspaces.grow_scored(members, run.tops, 8, 0.9, "score_mass")
    assert {"&".join(x.ids) for x in grown.where("dim = 2").collect()} == {k for k, q in got.items() if q >= 0.9 - 1e-12}


def profile(spark):
    return scoring.with_score(catalog.order_profile(spark, DATA), scoring.by_attribute("ext"))


def test_anchor_counts(spark):
    run = pipeline.grow(pipeline.grid(profile(spark), catalog.PROFILE_KINDS, Preset(11 / 20, 0.51, n_top=20)))
    assert run.present.count() == 89
    assert {r.dim: r["count"] for r in run.subs.groupBy("dim").count().collect() if r.dim > 1} == {2: 28, 3: 20, 4: 10, 5: 2}


def test_trends(spark):
    sweep = measures.threshold_sweep(profile(spark), {k: catalog.PROFILE_KINDS[k] for k in ("ext", "nlines", "qty")}, "theta_dom", (0.51, 0.8, 1.0), Preset(0.7, 0.51, 20))
    n = [r.intervals for r in sweep.orderBy("theta").collect()]
    assert n == sorted(n)
    sweep = measures.threshold_sweep(profile(spark), {k: catalog.PROFILE_KINDS[k] for k in ("ext", "nlines", "qty")}, "theta_q", (0.51, 0.8, 1.0), Preset(0.7, 0.51, 20))
    n = [r.subspaces for r in sweep.orderBy("theta").collect()]
    assert n == sorted(n, reverse=True)


def test_floors_change_nothing(spark):
    p = profile(spark)
    kinds = {"prio": "ordered", "segment": "unordered"}
    dom = buckets.attr_domains(p, kinds)
    plain = buckets.bucket_top_lists(p, dom, 20)
    floors = buckets.score_floors(p, dom, 20, 0.3)
    assert floors.count() > 0
    assert sorted(map(tuple, buckets.bucket_top_lists(p, dom, 20, floors=floors).collect())) == sorted(map(tuple, plain.collect()))


def test_edges(spark):
    form = {"a": "int", "b": "int"}
    kinds = {"a": "ordered", "b": "ordered"}
    for rows in ([], [(1, 1.0, 1, 1)], [(i, 5.0, i % 2, None) for i in range(4)]):
        run = pipeline.grow(pipeline.grid(items(spark, rows, form), kinds, Preset(0.51, 0.51, 5)))
        assert run.subs.where("dim > 1").count() == 0
    with pytest.raises(ValueError, match="0.5"):
        quality.check_threshold(0.5)
    neg = items(spark, [(i, float(-i), i % 2, i % 3) for i in range(12)], form)
    run = pipeline.grid(neg, kinds, Preset(0.9, 0.51, 3))
    with pytest.raises(ValueError, match="at least 0"):
        pipeline.grow(run, neg, "score_mass")
    tied = items(spark, [(i, 1.0, 0, 1) for i in range(5)], form)
    assert not quality.is_applicable(tied).first().applicable
    storm = items(spark, [(i, 1.0, i % 2, 1) for i in range(50)], form)
    with pytest.raises(ValueError, match="strict"):
        buckets.bucket_top_lists(storm, buckets.attr_domains(storm, kinds), 3, max_list_rows=10)


def test_selection_and_treatments(spark):
    run, clusters = pipeline.ranked_clusters(profile(spark), catalog.PROFILE_KINDS, Preset(0.7, 0.51, 20))
    shown, rounds = selection.select_diverse(clusters, run.domains, 5)
    rows = shown.collect()
    assert 0 < len(rows) <= 5 and len({r.meta_id for r in rows}) == len(rows) and rounds <= 20
    again = {r.cluster_id for r in selection.select_diverse(clusters, run.domains, 5)[0].collect()}
    assert again == {r.cluster_id for r in rows}
    apart = selection.select_disjoint(clusters, 4).orderBy("pick").collect()
    assert len({r.cluster_id for r in apart}) == 4
    best = selection.select_by_score(clusters, 5)
    flat = treatments.cluster_list(best, run.tops, 40).orderBy("place").collect()
    assert len({r.item_id for r in flat}) == len(flat) <= 40
    keep = treatments.cluster_list(best, run.tops, 40, consume=False).collect()
    assert len({r.item_id for r in keep}) == 40
    more = {r.cluster_id for r in selection.more_clusters(clusters, best).collect()}
    assert not more & {r.cluster_id for r in best.collect()}


def test_geo_rank_halves(spark):
    df = spark.createDataFrame([(1, 1.0, 0.0), (2, 0.0, 100.0)], "item_id long, v double, far double")
    got = {r.item_id: r.score for r in scoring.geo_rank(df.withColumn("v", F.lit(1.0)), [("v", "desc", 1.0)], F.col("far")).collect()}
    assert got[2] == got[1] / 2


def test_study_numbers():
    z, p = study.two_proportion_test(11, 126, 12, 304)
    assert z == pytest.approx(2.006, abs=1e-3) and p == pytest.approx(0.045, abs=1e-3)
    assert 331 + 304 + 100 + 126 == 861
    shares = [(56, 331), (43, 304), (15, 100), (25, 126)]
    assert all(study.two_proportion_test(*a, *b)[1] > 0.05 for a, b in itertools.combinations(shares, 2))


def test_boxes_cover_their_regions(spark):
    r = random.Random(3)
    df = items(spark, [(i, 0.0, r.choice([0, 0, 1, 3, 4]), r.choice([0, 1, 1, 2, 4])) for i in range(200)], {"a": "int", "b": "int"})
    units = density.dense_units(density.unit_members(df, density.equi_width(df, ["a", "b"])), 0.03)
    regions = density.dense_regions(units)
    n = {r.region: r["count"] for r in regions.where("dim = 2").groupBy("region").count().collect()}
    boxes = density.cover_boxes(regions.where("dim = 2")).groupBy("region").agg(F.sum("n_units").alias("n")).collect()
    assert all(b.n >= n[b.region] for b in boxes) and len(boxes) == len(n)


def test_targets(spark):
    p = catalog.order_profile(spark, DATA)
    made = targets.targets()
    assert len(made) == 100 and {len(t.required) for t in made} == set(range(3, 16)) and {len(t.desirable) for t in made} == set(range(1, 7))
    sizes = {r.target_id: r.matches for r in targets.target_sizes(p).collect()}
    stats = targets.attribute_values(p)
    assert all(targets.apply_target(p, made[i], stats).count() == sizes[i] for i in (0, 7, 44))


def test_plans(spark):
    lines = catalog.table(spark, DATA, "lineitem").where("l_quantity > 45").select("l_orderkey")
    text = plan_text(lines)
    assert "GreaterThan(l_quantity,45.0)" in text and "l_comment" not in text
    p = profile(spark)
    lists = buckets.bucket_top_lists(p, buckets.attr_domains(p, {"prio": "ordered"}), 20)
    assert has(lists, "WindowGroupLimit")
    assert "rangepartitioning" not in plan_text(lists)


def test_density_queries_have_no_limit_of_dimensions(spark, monkeypatch):
    """Rows that agree in five attributes make one unit of five dimensions, which alone is maximal."""
    names = ["price", "rtg_a0", "rtg_a1", "rtg_o0", "rtg_o2"]
    form = "item_id long, " + ", ".join(f"{n} int" for n in names)
    rows = [(i, *[1 if i < 10 else 2 + (i * (k + 3) // 7) % 4 for k in range(5)]) for i in range(40)]
    monkeypatch.setattr(registry, "RESTAURANT_KINDS", dict.fromkeys(names, "ordered"))
    monkeypatch.setattr(registry.catalog, "restaurants", lambda s, d: s.createDataFrame(rows, form))
    monkeypatch.setattr(registry, "_held", {})
    cell = [tuple((n, min(4, (r[k + 1] - 1) * 5 // 4)) for k, n in enumerate(names)) for r in rows]
    count = collections.Counter(c for r in cell for k in range(1, 6) for c in itertools.combinations(r, k))
    want = {"&".join(f"{n}#{b}" for n, b in u): c for u, c in count.items() if c >= 2}
    assert {r.key: r.support for r in registry.QUERIES["dense_units_all"](spark, "five").collect()} == want
    sets = [set(k.split("&")) for k in want]
    top = collections.Counter(len(a) for a in sets if not any(a < b for b in sets))
    assert {r.dim: r.n for r in registry.QUERIES["dense_maximal"](spark, "five").collect()} == dict(top) and top[5]
    assert registry.QUERIES["dense_pruned_subspaces"](spark, "five").agg(F.max("dim")).first()[0] == 5
    assert any(r.subspace.count("&") == 4 for r in registry.QUERIES["dense_boxes"](spark, "five").collect())
    assert any(r.key.count("&") == 4 for r in registry.QUERIES["dense_regions"](spark, "five").collect())


def test_growth_queries_have_no_limit_of_dimensions(spark, monkeypatch):
    """Four attributes that always agree make subspaces of four dimensions under every measure."""
    kinds = dict.fromkeys("abcd", "ordered")
    df = spark.createDataFrame([(i, float(1 + i), *[i % 2] * 4) for i in range(240)], "item_id long, score double, a int, b int, c int, d int")
    monkeypatch.setattr(registry, "PROFILE_KINDS", kinds)
    monkeypatch.setattr(registry, "RESTAURANT_KINDS", kinds)
    monkeypatch.setattr(registry, "by_ext", lambda s, d: df)
    monkeypatch.setattr(registry, "tasted", lambda s, d, taste: df)
    monkeypatch.setattr(registry, "_held", {})
    run = pipeline.grow(pipeline.grid(df, kinds, registry.PERF))
    assert run.subs.where("dim = 4").count() > 0
    sweep = measures.threshold_sweep(df, kinds, "theta_q", (0.51,)).first()
    assert sweep.subspaces == run.subs.where("dim > 1").count()
    assert {r.dim for r in registry.QUERIES["compare_taste3"](spark, "four").collect()} == {1, 2, 3, 4}
    assert any(r.key.count("&") == 3 for r in registry.QUERIES["subspaces_score"](spark, "four").collect())


def test_stage_times_take_every_target_with_matches(spark, monkeypatch):
    """Five targets, one of which matches nothing: the others are timed, in all four attributes."""
    kinds = dict.fromkeys("abcd", "ordered")
    rows = [(i, *[i % 2] * 4, *[float(i)] * 6) for i in range(600)]
    df = spark.createDataFrame(rows, "item_id long, a int, b int, c int, d int, " + ", ".join(f"{r} double" for r in targets.RANKED))
    monkeypatch.setattr(registry, "PROFILE_KINDS", kinds)
    monkeypatch.setattr(registry, "spread", lambda s, d: df)
    monkeypatch.setattr(registry, "_held", {})
    made = [targets.Target(t, [("item_id", 0.5, 0)], [("ext", "desc", 1.0)], 0) for t in range(5)]
    monkeypatch.setattr(registry.targets, "targets", lambda: made)
    monkeypatch.setattr(registry.batch, "attribute_values", lambda d: {})
    monkeypatch.setattr(registry.batch, "predicate", lambda t, values: f"item_id < {[600, 0, 500, 301, 600][t.target_id]}")
    found = registry.batch_of(spark, "targets")
    assert {r.target_id: r.matches for r in found.stats.collect()} == {0: 600, 2: 500, 3: 301, 4: 600}
    times = registry.QUERIES["stage_times"](spark, "targets").collect()
    assert {r.stage for r in times} == {"stage1", "stage2", "stage3", "total"} and all(r.min > 0 for r in times)
    assert {(r.target_id, r.dim) for r in registry.QUERIES["subspaces_multi_target"](spark, "targets").collect()} == {(t, d) for t in (0, 2, 3, 4) for d in (1, 2, 3, 4)}


# Many targets, guards and measures


def test_batch_equals_the_single_way(spark):
    """Lists, intervals and subspaces of each target as the table operators give them for that target alone."""
    from rankscope.operators import batch
    from rankscope.sources import catalog, targets

    p = staged_table(catalog.order_profile(spark, DATA), "profile")
    values, chosen = targets.attribute_values(p), [t for t in targets.targets() if t.target_id in (0, 5, 20)]
    kinds = {k: catalog.PROFILE_KINDS[k] for k in ("totalprice", "prio", "segment", "nlines", "ext", "status")}
    preset = pipeline.Preset(0.6, 0.6, n_top=20)
    for sample in (0.0, 0.3):
        found = batch.many_lists(p, kinds, chosen, n=20, values=values, sample=sample)
        got = batch.many_subspaces(found, kinds, [batch.Setting(0.6, 0.6)], n=20).collect()
        for t in chosen:
            df = staged_table(scoring.attribute_rank(targets.apply_target(p, t, values), t.desirable), "target")
            run = pipeline.grow(pipeline.grid(df, kinds, preset))
            assert {(r.key, r.hits) for r in got if r.target_id == t.target_id and r.kind == "subspace"} == {(r.key, r.hits) for r in run.subs.select(F.array_join("ids", "&").alias("key"), "hits").collect()}
            assert {r.key for r in got if r.target_id == t.target_id and r.kind == "interval"} == {f"{r.attr}#{r.lo}-{r.hi}" for r in run.present.collect()}


def test_targets_leave_something_out(spark):
    from rankscope.sources import catalog, targets

    p = staged_table(catalog.order_profile(spark, DATA), "profile")
    values, n = targets.attribute_values(p), p.count()
    wanted = {(a, s, k) for t in targets.targets() for a, s, k in t.required if len(values[a]) > 1}
    row = p.agg(*[F.count_if(F.expr(targets.requirement(a, s, k, values[a]))).alias(f"x{i}") for i, (a, s, k) in enumerate(sorted(wanted))]).first()
    assert all(v < n for v in row)


def test_list_made_long_by_ties_is_an_error(spark):
    df = spark.range(500).select(F.col("id").alias("item_id"), (F.col("id") % 2).alias("x"), F.lit(1.0).alias("score"))
    with pytest.raises(ValueError, match="holds 250 items"):
        pipeline.grid(df, {"x": "ordered"}, pipeline.Preset(0.6, 0.6, n_top=10), max_list_rows=100)


def test_attribute_of_too_many_values_is_an_error(spark):
    from rankscope.operators import buckets

    df = spark.range(3000).select(F.col("id").alias("item_id"), F.col("id").alias("x"), F.col("id").cast("string").alias("s"))
    with pytest.raises(ValueError, match="x has 3000 values"):
        buckets.attr_domains(df, {"x": "ordered"}, mode="value")
    with pytest.raises(ValueError, match="s has 3000 values"):
        buckets.attr_domains(df, {"s": "unordered"})


def test_items_of_subspaces_by_either_way(spark, monkeypatch):
    """An interval that holds every item: subspaces sent to the rows, or met in salted parts."""
    from rankscope.operators import subspaces

    members = spark.range(2000).select(F.col("id").alias("item_id"), F.col("id").cast("double").alias("score"), F.when(F.col("id") % 3 == 0, F.array(F.lit("a#0-0"), F.lit("b#1-1"))).otherwise(F.array(F.lit("a#0-0"))).alias("has"))
    subs = spark.createDataFrame([(["a#0-0"], "x"), (["a#0-0", "b#1-1"], "y")], "ids array<string>, key string")
    sent = {(r.key, r.item_id) for r in subspaces.met(members, subs, "key").collect()}
    monkeypatch.setattr(subspaces, "SENT", 0)
    assert {(r.key, r.item_id) for r in subspaces.met(members, subs, "key").collect()} == sent
    assert len(sent) == 2000 + 667


def test_exhaustive_search_finds_what_growth_finds(spark):
    from rankscope.operators import subspaces

    r = random.Random(3)
    rows = [(f"{a}#{i}-{i}", a, item, float(-item)) for a in "abc" for i in range(3) for item in r.sample(range(30), 14)]
    lists = spark.createDataFrame(rows, "id string, attr string, item_id long, score double")
    found = {k: {(tuple(x.ids), x.hits) for x in f(lists, 10, 0.6).collect()} for k, f in (("all", subspaces.exhaustive_subspaces), ("grown", subspaces.grow_subspaces))}
    assert {x for x in found["all"] if len(x[0]) > 1} == {x for x in found["grown"] if len(x[0]) > 1} and found["all"]
    with pytest.raises(ValueError, match="choices"):
        subspaces.exhaustive_subspaces(lists, 10, 0.6, most=5)


def test_complementary_error_function(spark):
    import math

    from rankscope.operators import study

    xs = [0.0, 0.1, 0.5, 1.0, 1.7, 3.0]
    got = spark.createDataFrame([(x,) for x in xs], "x double").select(study.erfc(F.col("x")).alias("y")).collect()
    assert all(abs(r.y - math.erfc(x)) < 2e-7 for x, r in zip(xs, got, strict=True))


def test_polynomial_fit(spark):
    from rankscope.operators import measures

    rows = spark.createDataFrame([(float(i), 2.0 * i * i + 1) for i in range(3, 18)], "x double, y double")
    got = {r.degree: r for r in measures.polynomial_fit(rows, "x", "y").collect()}
    assert got[2].r2 == pytest.approx(1) and got[2].lead == pytest.approx(2) and got[1].r2 < 0.99


def test_grid_of_a_stream_goes_on_after_a_restart(spark, tmp_path):
    from rankscope.operators import buckets
    from rankscope.streaming import grid as grids

    df = spark.range(400).select(F.col("id").alias("item_id"), F.col("id").cast("double").alias("score"), (F.col("id") % 2).alias("x"))
    domains = buckets.attr_domains(df, {"x": "ordered"})
    folder, base = f"{tmp_path}/in", f"{tmp_path}/grid"
    for part in (df.where("item_id < 300"), df.where("item_id >= 300")):
        part.coalesce(1).write.mode("append").parquet(folder)
        lists = grids.stream_lists(spark.readStream.schema(df.schema).parquet(folder), domains, 5, base=base)
    assert {(r.pos, r.item_id) for r in lists.collect()} == {(i % 2, i) for i in range(390, 400)}


def test_shared_folder_is_asked_for_on_a_cluster(spark, monkeypatch):
    from rankscope.plans import staging

    class Far:
        class conf:
            get = staticmethod(lambda *a: None)

        class sparkContext:
            master = "spark://far:7077"
            getCheckpointDir = staticmethod(lambda: None)

    with pytest.raises(RuntimeError, match="checkpoint"):
        staging.shared_dir(Far)
    df = staging.staged(spark.range(3), "x")
    staging.discard(df)
    with pytest.raises(Exception, match="PATH_NOT_FOUND|does not exist|FileNotFound"):
        df.sparkSession.read.parquet(df._staged_path).count()
