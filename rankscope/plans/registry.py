"""Queries over the given tables by name, and their DuckDB twins where SQL can say them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rankscope import pipeline
from rankscope.functions import quality, scoring
from rankscope.operators import batch, buckets, density, intervals, measures, selection, study, subspaces, top, treatments
from rankscope.pipeline import COMPARE, PERF, STUDY, Preset
from rankscope.plans import sql
from rankscope.plans.staging import discard, staged
from rankscope.sources import catalog, targets
from rankscope.sources.catalog import PROFILE_KINDS, RESTAURANT_KINDS, table

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}

TASTE = [("price", "asc", 1.0), ("rtg_a0", "desc", 1.0), ("rtg_a1", "desc", 1.0), ("rtg_o0", "desc", 1.0), ("rtg_o2", "desc", 1.0)]
TASTE3, TASTE7 = TASTE[:3], [*TASTE, ("rtg_a2", "desc", 1.0), ("rtg_o4", "desc", 1.0)]
WANTED = [("ext", "desc", 1.0), ("nlines", "desc", 1.0), ("totalprice", "asc", 1.0)]
NEED51, NEED70 = quality.need(0.51, 100), quality.need(0.7, 100)


def query(name: str, oracle: str | None = None):
    def put(f: Query) -> Query:
        QUERIES[name] = f
        if oracle:
            ORACLES[name] = oracle
        return f

    return put


_held: dict[tuple, object] = {}


def held(spark: SparkSession, sf_dir: str, what: str, make: Callable[[], object]):
    """What several queries of one session read from the same folder: stages of one run, kept as staged tables."""
    key = (spark.sparkContext.applicationId, id(spark), sf_dir, what)
    if key not in _held:
        if len(_held) > 200:
            _held.clear()
        _held[key] = make()
    return _held[key]


def profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    return catalog.order_profile(spark, sf_dir)


def spread(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The profile, written once in parts for all cores; a join of five tables is planned and run once a session."""
    return held(spark, sf_dir, "profile", lambda: written(spark, sf_dir))


def written(spark: SparkSession, sf_dir: str) -> DataFrame:
    return staged(profile(spark, sf_dir).repartition(2 * spark.sparkContext.defaultParallelism), "profile")


def by_ext(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scoring.with_score(spread(spark, sf_dir), scoring.by_attribute("ext"))


def tasted(spark: SparkSession, sf_dir: str, taste=TASTE) -> DataFrame:
    return scoring.attribute_rank(catalog.restaurants(spark, sf_dir), taste)


def run_of(spark: SparkSession, sf_dir: str, preset: Preset, name: str, **options) -> pipeline.Run:
    return held(spark, sf_dir, f"run {preset} {options}", lambda: pipeline.grow(pipeline.grid(by_ext(spark, sf_dir), PROFILE_KINDS, preset), **options))


def alone(spark: SparkSession, sf_dir: str, make: Callable[[DataFrame], object]):
    """What make finds in the profile by ext, from the given tables and nothing that another query left; its results must be staged."""
    p = written(spark, sf_dir)
    out = make(scoring.with_score(p, scoring.by_attribute("ext")))
    discard(p)
    return out


def run_alone(spark: SparkSession, sf_dir: str, preset: Preset, max_dim: int) -> pipeline.Run:
    return alone(spark, sf_dir, lambda p: pipeline.grow(pipeline.grid(p, PROFILE_KINDS, preset), max_dim=max_dim))


def clusters_alone(spark: SparkSession, sf_dir: str, preset: Preset) -> tuple[pipeline.Run, DataFrame]:
    return alone(spark, sf_dir, lambda p: pipeline.ranked_clusters(p, PROFILE_KINDS, preset, engine="maximal"))


def grid_of(spark: SparkSession, sf_dir: str) -> pipeline.Run:
    return held(spark, sf_dir, "grid", lambda: pipeline.grid(by_ext(spark, sf_dir), PROFILE_KINDS, PERF))


def clusters_of(spark: SparkSession, sf_dir: str, preset: Preset) -> tuple[pipeline.Run, DataFrame]:
    return held(spark, sf_dir, f"clusters {preset}", lambda: pipeline.ranked_clusters(by_ext(spark, sf_dir), PROFILE_KINDS, preset))


# Derived views

VIEW = "item_id, totalprice, oyear, omonth, status, prio, acctbal, segment, region, nlines, qty, ext, maxdisc, maxtax, nparts, nret, nopen, maxsize, has_return, is_open, nation, avgret, nx, ny"
query("order_profile", f"WITH {sql.PROFILE} SELECT {VIEW} FROM profile")(profile)
query("restaurants", f"WITH {sql.RESTAURANTS} SELECT * FROM rests")(lambda s, d: catalog.restaurants(s, d))


@query("search_log", f"WITH {sql.SEARCHES} SELECT search_id, user_id, treatment, array_to_string(faved_positions, ',') AS faved_positions, array_to_string(faved_groups, ',') AS faved_groups, n_events FROM log")
def search_log(spark, sf_dir):
    join = lambda c: F.array_join(F.transform(c, lambda x: x.cast("string")), ",")
    return catalog.search_log(spark, sf_dir).withColumns({c: join(c) for c in ("faved_positions", "faved_groups")})


@query("targets", "SELECT c_custkey AS seeker_id, CAST(t AS INTEGER) AS target_id, c_nationkey AS seeker_nation, CAST(3 + t % 13 AS INTEGER) AS n_required, CAST(1 + t % 6 AS INTEGER) AS n_desirable FROM (SELECT *, c_custkey % 100 AS t FROM customer)")
def target_rows(spark, sf_dir):
    """The target profile of every customer as a seeker."""
    return targets.seekers(table(spark, sf_dir, "customer")).drop("required", "desirable")


@query("target_sizes", f"WITH {sql.matches()} SELECT CAST(t AS INTEGER) AS target_id, count(item_id) AS matches FROM range(100) r(t) LEFT JOIN hit ON target_id = t GROUP BY t")
def target_sizes(spark, sf_dir):
    return targets.target_sizes(spread(spark, sf_dir))


# Ranking functions


def ranked(name: str, score: Callable[[SparkSession, str], DataFrame], text: str, where: str = "true"):
    query(name, f"WITH {sql.PROFILE} SELECT item_id, round(CAST({text} AS DOUBLE), 6) AS score FROM profile WHERE {where}")(lambda s, d: score(s, d).select("item_id", F.round("score", 6).alias("score")))


ranked("rank_single", lambda s, d: scoring.with_score(profile(s, d), scoring.by_attribute("totalprice", False)), "-totalprice")
ranked("rank_weighted", lambda s, d: scoring.with_score(profile(s, d), scoring.weighted_sum({"qty": 0.3, "nlines": 0.7})), "0.3 * qty + 0.7 * nlines")
ranked("rank_ordinal", lambda s, d: scoring.with_score(profile(s, d), scoring.by_ordinal("status", ["F", "P", "O"])), "CASE status WHEN 'F' THEN 3 WHEN 'P' THEN 2 ELSE 1 END")
ranked("rank_attribute", lambda s, d: scoring.attribute_rank(profile(s, d), WANTED), sql.components("profile", WANTED))
ranked("rank_distance", lambda s, d: scoring.attribute_distance(profile(s, d), WANTED), f"({sql.components('profile', WANTED)}) - 3")
ranked("rank_geo", lambda s, d: scoring.geo_rank(profile(s, d), WANTED, scoring.planar(F.col("nx"), F.col("ny"), (2.0, 2.0)), 100.0), f"({sql.components('profile', WANTED)}) / (1 + sqrt((nx - 2) * (nx - 2) + (ny - 2) * (ny - 2)) / 100)")
ranked("rank_income_distance", lambda s, d: scoring.with_score(profile(s, d), scoring.inverse_distance_income("acctbal", scoring.planar(F.col("nx"), F.col("ny"), (2.0, 2.0)))), "acctbal / (1 + sqrt((nx - 2) * (nx - 2) + (ny - 2) * (ny - 2)))")
ranked("radius_filter", lambda s, d: scoring.with_score(scoring.within_radius(profile(s, d), "nx", "ny", (2.0, 2.0), 1.5), scoring.by_attribute("ext")), "ext", "sqrt((nx - 2) * (nx - 2) + (ny - 2) * (ny - 2)) <= 1.5")


@query("rank_embedding", "SELECT v.vec_id, round(list_cosine_similarity(CAST(v.embedding AS DOUBLE[]), CAST(s.embedding AS DOUBLE[])), 6) AS score FROM embeddings v, (SELECT embedding FROM embeddings ORDER BY vec_id LIMIT 1) s")
def rank_embedding(spark, sf_dir):
    e = table(spark, sf_dir, "embeddings")
    seed = e.orderBy("vec_id").select("embedding").first()[0]
    return e.select("vec_id", F.round(scoring.cosine_to("embedding", seed), 6).alias("score"))


D_EXT = f"WITH RECURSIVE {sql.PROFILE}, d AS (SELECT *, ext AS score FROM profile)"


def top_query(name: str, ties: str, rank: str):
    order = "score DESC, item_id" if ties == "strict" else "score DESC"
    query(name, f"{D_EXT} SELECT segment, item_id, score, CAST(rk AS INTEGER) AS rk FROM (SELECT *, {rank}() OVER (PARTITION BY segment ORDER BY {order}) AS rk FROM d) WHERE rk <= 50")(
        lambda s, d: top.top_n(by_ext(s, d), ["segment"], 50, ties, 8 if ties == "competition" else 0).select("segment", "item_id", "score", "rk")
    )


top_query("topn_competition", "competition", "rank")
top_query("topn_strict", "strict", "row_number")
top_query("topn_dense", "dense", "dense_rank")
LISTED = f"{D_EXT}, l AS (SELECT *, CAST(row_number() OVER (ORDER BY score DESC, item_id) AS INTEGER) AS pos FROM d QUALIFY pos <= 100)"
query("top_list", f"{LISTED} SELECT pos, item_id, score FROM l")(lambda s, d: top.top_list(by_ext(s, d)).select("pos", "item_id", "score"))
query("top_groups", f"{LISTED} SELECT pos, CAST((pos - 1) // 10 AS INTEGER) AS grp, item_id, ((pos - 1) // 10 * 10 + 1) || '-' || ((pos - 1) // 10 * 10 + 10) AS label FROM l")(lambda s, d: top.top_groups(by_ext(s, d)).select("pos", "grp", "item_id", "label"))
query("top_score_curve", " UNION ALL ".join(f"SELECT * FROM ({LISTED.replace('ext AS score', f'({sql.components(chr(112), WANTED)}) / (1 + sqrt((nx - {x}) * (nx - {x}) + (ny - {y}) * (ny - {y})) / 100) AS score')} SELECT {n} AS seeker, pos, round(score, 6) AS score FROM l)" for n, x, y in ((0, 0, 0), (12, 2, 2), (24, 4, 4))))(
    lambda s, d: __import__("functools").reduce(DataFrame.unionByName, [top.top_score_curve(scoring.geo_rank(profile(s, d), WANTED, scoring.planar(F.col("nx"), F.col("ny"), (float(x), float(y))))).select(F.lit(n).alias("seeker"), "pos", F.round("score", 6).alias("score")) for n, x, y in ((0, 0, 0), (12, 2, 2), (24, 4, 4))])
)
query("discovery_depth", f"{LISTED} SELECT segment AS value, min(pos) AS first_pos FROM l GROUP BY segment")(lambda s, d: top.discovery_depth(by_ext(s, d), "segment"))
query("top_homogeneity", f"{LISTED}, x AS (SELECT 'segment' AS attr, segment AS v FROM l UNION ALL SELECT 'status', status FROM l UNION ALL SELECT 'region', region FROM l), c AS (SELECT attr, v, count(*) / 100.0 AS p FROM x GROUP BY attr, v) SELECT attr, count(*) AS n_values, round(max(p), 6) AS top_share, round(sum(-p * log2(p)), 6) AS entropy FROM c GROUP BY attr")(
    lambda s, d: top.top_homogeneity(by_ext(s, d), ["segment", "status", "region"])
)
query("interval_items", f"{D_EXT} SELECT item_id, score FROM d WHERE nlines BETWEEN 4 AND 5")(lambda s, d: top.interval_items(by_ext(s, d), "nlines", 4, 5).select("item_id", "score"))
query("score_histogram", f"WITH {sql.RESTAURANTS}, d AS (SELECT {sql.components('rests', TASTE)} AS score FROM rests) SELECT band, count(*) AS n, round(count(*) / CAST(sum(count(*)) OVER () AS DOUBLE), 6) AS share FROM (SELECT CAST(least(4, floor(score)) AS INTEGER) AS band FROM d) GROUP BY band")(
    lambda s, d: top.score_histogram(tasted(s, d), 1.0, 5)
)
query("applicability", f"{D_EXT} SELECT count(*) AS n, count(*) FILTER (score = (SELECT max(score) FROM d)) AS tied, round(count(*) FILTER (score = (SELECT max(score) FROM d)) / CAST(count(*) AS DOUBLE), 6) AS share, true AS applicable FROM d")(lambda s, d: quality.is_applicable(by_ext(s, d)))
query("applicability_tied", "SELECT count(*) AS n, count(*) AS tied, 1.0::DOUBLE AS share, false AS applicable FROM orders WHERE o_orderstatus = 'F'")(
    lambda s, d: quality.is_applicable(scoring.with_score(table(s, d, "orders").where("o_orderstatus = 'F'"), scoring.by_ordinal("o_orderstatus", ["F", "P", "O"])))
)
SHAPE = "t AS (SELECT score AS s, row_number() OVER (ORDER BY score DESC, item_id) AS rk FROM d QUALIFY rk <= 100), m AS (SELECT (rk - 1) // 10 AS k, avg(s) AS m FROM t GROUP BY 1), e AS (SELECT (arg_min(m, k) - arg_max(m, k)) / abs(arg_min(m, k)) AS fall FROM m), h AS (SELECT count(*) AS heads FROM t, (SELECT (max(s) + min(s)) / 2 AS mid FROM t) WHERE s >= mid), f AS (SELECT count(*) AS falls FROM (SELECT (m - lead(m) OVER (ORDER BY k)) / abs(m) AS x FROM m) WHERE x >= 0.02)"
query("measure_choice", f"{D_EXT}, {SHAPE} SELECT CASE WHEN fall < 0.1 OR heads < 10 THEN 'overlap' WHEN falls >= 3 THEN 'ndcg_mean' ELSE 'score_mass' END AS measure, round(fall, 6) AS drop_share, heads, falls FROM e, h, f")(lambda s, d: quality.recommend_measure(by_ext(s, d)))

# Stage 1

G = sql.profile_grid()
query("domains", f"WITH {G} SELECT attr, pos, n FROM ps WHERE attr IN (SELECT attr FROM coded)")(lambda s, d: buckets.domain_table(p := by_ext(s, d), buckets.attr_domains(p, PROFILE_KINDS)).select("attr", "pos", F.col("n").alias("n")))
FEW = "SELECT 'prio' AS attr, prio AS v FROM profile UNION ALL SELECT 'nlines', nlines FROM profile UNION ALL SELECT 'omonth', omonth FROM profile"
query("buckets_value", f"WITH {sql.PROFILE} SELECT attr, CAST(dense_rank() OVER (PARTITION BY attr ORDER BY v) - 1 AS INTEGER) AS pos, count(*) AS n FROM ({FEW}) GROUP BY attr, v")(
    lambda s, d: buckets.domain_table(p := profile(s, d), buckets.attr_domains(p, dict.fromkeys(("prio", "nlines", "omonth"), "ordered"), mode="value")).select("attr", "pos", "n")
)
query("buckets_width", f"WITH {sql.PROFILE}, x AS (SELECT ext AS v, min(ext) OVER () AS a, max(ext) OVER () AS b FROM profile) SELECT CAST(dense_rank() OVER (ORDER BY k) - 1 AS INTEGER) AS pos, count(*) AS n FROM (SELECT least(7, floor((v - a) * 8 / (b - a))) AS k FROM x) GROUP BY k")(
    lambda s, d: buckets.domain_table(p := profile(s, d), buckets.attr_domains(p, {"ext": "ordered"}, 8, mode="width")).select("pos", "n")
)
DEPTH = "x AS (SELECT 'ext' AS attr, ext AS v FROM profile UNION ALL SELECT 'acctbal', acctbal FROM profile), c AS (SELECT attr, list_distinct(quantile_disc(v, [0.2, 0.4, 0.6, 0.8])) AS cs FROM x GROUP BY attr), b AS (SELECT attr, v, len(list_filter(cs, lambda k: v >= k)) AS code FROM x JOIN c USING (attr))"
TEXT_OF = "CASE WHEN {0} = floor({0}) THEN CAST(CAST({0} AS BIGINT) AS VARCHAR) ELSE CAST({0} AS VARCHAR) END"
query("buckets_depth", f"WITH {sql.PROFILE}, {DEPTH} SELECT attr, 'ordered' AS kind, CAST(row_number() OVER (PARTITION BY attr ORDER BY code) - 1 AS INTEGER) AS pos, {TEXT_OF.format('min(v)')} AS low, {TEXT_OF.format('max(v)')} AS high, count(*) AS n FROM b GROUP BY attr, code")(lambda s, d: buckets.domain_table(p := profile(s, d), buckets.attr_domains(p, {"ext": "ordered", "acctbal": "ordered"}, mode="depth")))
query("buckets_cuts", "SELECT CAST(CASE WHEN c_acctbal < 0 THEN 0 WHEN c_acctbal < 2500 THEN 1 WHEN c_acctbal < 7500 THEN 2 ELSE 3 END AS INTEGER) AS pos, count(*) AS n FROM customer GROUP BY 1")(
    lambda s, d: buckets.domain_table(p := table(s, d, "customer"), buckets.attr_domains(p, {"c_acctbal": "ordered"}, mode="cuts", cuts={"c_acctbal": [0.0, 2500.0, 7500.0]})).select("pos", "n")
)
BT = "SELECT attr, pos, item_id, score, CAST(rk AS INTEGER) AS rk FROM bt"
query("bucket_top", f"WITH {G} {BT}")(lambda s, d: grid_of(s, d).lists)


def lists_with(**options) -> Query:
    def run(spark, sf_dir):
        p = by_ext(spark, sf_dir)
        dom = buckets.attr_domains(p, PROFILE_KINDS)
        floors = buckets.score_floors(p, dom, 100, 0.2) if options.get("floors") else None
        return buckets.bucket_top_lists(p, dom, 100, floors=floors, salts=options.get("salts", 0))

    return run


query("bucket_top_floors", f"WITH {G} {BT}")(lists_with(floors=True))
query("bucket_top_salted", f"WITH {G} {BT}")(lists_with(salts=8))




def batch_of(spark: SparkSession, sf_dir: str) -> batch.Lists:
    """Stage 1 of all hundred targets."""
    return held(spark, sf_dir, "batch", lambda: batch.many_lists(spread(spark, sf_dir), PROFILE_KINDS, targets.targets()))


@query("bucket_top_multi_target", f"WITH {sql.target_lists()} SELECT CAST(target_id AS INTEGER) AS target_id, attr, pos, count(*) AS items, CAST(sum(item_id * rk) AS BIGINT) AS ranked, round(min(score), 6) AS least, round(max(score), 6) AS most FROM bt GROUP BY target_id, attr, pos")
def bucket_top_multi_target(spark, sf_dir):
    """The lists of the hundred targets in one pass, a row a list."""
    rows = batch.with_positions(batch_of(spark, sf_dir).lists)
    ends = [F.round(F.min("score"), 6).alias("least"), F.round(F.max("score"), 6).alias("most")]
    return rows.groupBy("target_id", "attr", F.col("pos").cast("int").alias("pos")).agg(F.count("*").alias("items"), F.sum(F.col("item_id") * F.col("rk")).alias("ranked"), *ends)


@query("subspaces_multi_target")
def subspaces_multi_target(spark, sf_dir):
    """Subspaces of every target by dimension, grown side by side until none is left."""
    rows = batch.many_subspaces(batch_of(spark, sf_dir), PROFILE_KINDS).where("kind = 'subspace'")
    return rows.groupBy("target_id", "dim").agg(F.count("*").alias("n"), F.max("hits").alias("most_hits"))


# Stage 2

SHARES = f"CASE WHEN lft >= {NEED51} AND rgt >= {NEED51} THEN 'both' WHEN lft >= {NEED51} THEN 'left' WHEN rgt >= {NEED51} THEN 'right' ELSE 'none' END AS verdict"
query("dominance_pairs", f"WITH {G} SELECT attr, lo, hi, CAST(cut AS INTEGER) AS cut, round(lft / 100.0, 6) AS left_share, round(rgt / 100.0, 6) AS right_share, {SHARES} FROM splits")(lambda s, d: intervals.dominance_pairs(grid_of(s, d).split, 100))
query("dominance_verdicts", f"WITH {G} SELECT verdict, count(*) AS n FROM (SELECT {SHARES} FROM splits) GROUP BY verdict")(lambda s, d: intervals.dominance_pairs(grid_of(s, d).split, 100).groupBy("verdict").agg(F.count("*").alias("n")))
PRESENT = "SELECT attr, lo, hi FROM present"
query("expand_by_width", f"WITH {G} {PRESENT}")(lambda s, d: grid_of(s, d).present)
query("expand_fixpoint", f"WITH {G} {PRESENT}")(lambda s, d: intervals.expand_intervals(grid_of(s, d).spans, grid_of(s, d).split, "passes"))
query("expand_pass1", f"WITH {sql.profile_grid(passes=1)} {PRESENT}")(lambda s, d: intervals.expand_intervals(grid_of(s, d).spans, grid_of(s, d).split, "passes", max_passes=1))
query("expand_literal_guard", f"WITH {sql.profile_grid(guard='dominated')} {PRESENT}")(lambda s, d: intervals.expand_intervals(grid_of(s, d).spans, grid_of(s, d).split, guard="dominated"))
query("expand_all_splits", f"WITH {sql.profile_grid(every=True)} {PRESENT}")(lambda s, d: intervals.expand_intervals(grid_of(s, d).spans, grid_of(s, d).split, mode="all_splits"))
query("tight_violations", f"WITH {G} SELECT 0 AS violations, count(*) AS intervals FROM present")(lambda s, d: intervals.tight_violations(grid_of(s, d).present, grid_of(s, d).split).agg(F.count("*").cast("int").alias("violations")).join(grid_of(s, d).present.agg(F.count("*").alias("intervals"))))
query("expand_theta_sweep", " UNION ALL ".join(f"SELECT * FROM (WITH {sql.profile_grid(theta_dom=t)} SELECT {t}::DOUBLE AS theta, count(*) AS intervals FROM present)" for t in (0.51, 0.6, 0.7, 0.8, 0.9, 1.0)))(
    lambda s, d: measures.threshold_sweep(by_ext(s, d), PROFILE_KINDS, "theta_dom", base=Preset(1.0, 0.51), max_dim=1).select("theta", "intervals")
)

# Stage 3 and the measures

SUB = f"WITH RECURSIVE {G}, {sql.subspaces(0.51)}"
KEYS = "SELECT CAST(dim AS INTEGER) AS dim, key, CAST(hits AS INTEGER) AS hits FROM keyed"


def keyed(subs: DataFrame) -> DataFrame:
    return subs.select("dim", F.array_join("ids", "&").alias("key"), "hits")


query("subspaces_all", f"{SUB} {KEYS}")(lambda s, d: keyed(run_of(s, d, PERF, "").subs))
query("subspaces_k2", f"{SUB} {KEYS} WHERE dim = 2")(lambda s, d: keyed(run_alone(s, d, PERF, 2).subs.where("dim = 2")))
query("subspaces_k3", f"{SUB} {KEYS} WHERE dim = 3")(lambda s, d: keyed(run_alone(s, d, PERF, 3).subs.where("dim = 3")))
query("subspaces_pruned", f"{SUB} {KEYS}")(lambda s, d: keyed(subspaces.grow_subspaces(grid_of(s, d).tops, 100, 0.51, prune=True)))
query("subspaces_fp", f"{SUB} {KEYS}")(lambda s, d: keyed(subspaces.grow_subspaces(grid_of(s, d).tops, 100, 0.51, engine="fp")))
query("subspaces_topdown", f"{SUB} {KEYS} WHERE list_bool_and(list_transform(ids, lambda x: split_part(x, '#', 1) IN ('maxdisc', 'maxsize', 'maxtax', 'nlines', 'nparts')))")(
    lambda s, d: keyed(subspaces.grow_subspaces(grid_of(s, d).tops.where("attr in ('maxdisc', 'maxsize', 'maxtax', 'nlines', 'nparts')"), 100, 0.51, engine="topdown"))
)
query("subspaces_strict", f"{SUB} {KEYS} WHERE hits >= 51")(lambda s, d: keyed(subspaces.grow_subspaces(grid_of(s, d).tops, 100, 0.51, level1="strict")))
query("subspaces_early_stop")(lambda s, d: keyed(subspaces.grow_subspaces(grid_of(s, d).tops, 100, 0.51, early_stop="disjoint")))
query("subspace_counts", f"{SUB} SELECT CAST(dim AS INTEGER) AS dim, count(*) AS n FROM keyed GROUP BY dim")(lambda s, d: run_of(s, d, PERF, "").subs.groupBy("dim").agg(F.count("*").alias("n")))
query("stage_counts", f"{SUB} SELECT 'buckets' AS stage, 1 AS level, count(*) AS n FROM ps WHERE attr IN (SELECT attr FROM coded) UNION ALL SELECT 'intervals', hi - lo + 1, count(*) FROM present GROUP BY hi - lo UNION ALL SELECT 'subspaces', CAST(dim AS INTEGER), count(*) FROM keyed GROUP BY dim")(
    lambda s, d: measures.stage_counts(run_of(s, d, PERF, ""))
)
query("overlap_2d", f"WITH {G} SELECT a.id || '&' || b.id AS key, CAST(len(list_intersect(a.items, b.items)) AS INTEGER) AS hits FROM iv a JOIN iv b ON a.attr < b.attr WHERE len(list_intersect(a.items, b.items)) > 0")(
    lambda s, d: subspaces.candidates_by_items(grid_of(s, d).tops, 1).select(F.array_join("ids", "&").alias("key"), "hits")
)


def members_of(spark, sf_dir) -> DataFrame:
    run = grid_of(spark, sf_dir)
    return held(spark, sf_dir, "members", lambda: staged(subspaces.memberships(by_ext(spark, sf_dir), run.domains, run.present), "members"))


def two_dims(spark, sf_dir) -> DataFrame:
    return held(spark, sf_dir, "pairs", lambda: staged(subspaces.pairs_of(grid_of(spark, sf_dir).tops), "pairs"))


query("overlap_literal_2d", ORACLES["overlap_2d"])(lambda s, d: subspaces.overlap_placed(by_ext(s, d), grid_of(s, d).domains, two_dims(s, d), grid_of(s, d).tops, 100))
SCORED = f"""WITH {G},
mem AS (SELECT c.item_id, c.score, p.attr, p.attr || '#' || p.lo || '-' || p.hi AS id FROM coded c JOIN present p ON p.attr = c.attr AND c.pos BETWEEN p.lo AND p.hi),
own AS (SELECT a.id || '&' || b.id AS key, a.score, row_number() OVER (PARTITION BY a.id, b.id ORDER BY a.score DESC) AS r FROM mem a JOIN mem b ON a.item_id = b.item_id AND a.attr < b.attr QUALIFY r <= 100),
ids AS (SELECT DISTINCT id, attr FROM tops),
uni AS (SELECT key, score, row_number() OVER (PARTITION BY key ORDER BY score DESC) AS r FROM (SELECT a.id || '&' || b.id AS key, t.item_id, max(t.score) AS score FROM ids a JOIN ids b ON a.attr < b.attr JOIN tops t ON t.id IN (a.id, b.id) GROUP BY 1, 2) QUALIFY r <= 100)"""
query("score_mass_2d", f"{SCORED} SELECT o.key, round(o.s / u.s, 6) AS quality FROM (SELECT key, sum(score) AS s FROM own GROUP BY key) o JOIN (SELECT key, sum(score) AS s FROM uni GROUP BY key) u USING (key)")(
    lambda s, d: subspaces.qualities(members_of(s, d), two_dims(s, d), grid_of(s, d).tops, 100, "score_mass").select("key", F.round("quality", 6).alias("quality"))
)
GAINS = "SELECT u.key, u.r, sum(coalesce(o.score, 0) / greatest(1.0, log2(u.r))) OVER w AS a, sum(u.score / greatest(1.0, log2(u.r))) OVER w AS b FROM uni u LEFT JOIN own o ON o.key = u.key AND o.r = u.r WINDOW w AS (PARTITION BY u.key ORDER BY u.r)"
query("ndcg_2d", f"{SCORED}, g AS ({GAINS}) SELECT key, round(avg(a / b), 6) AS quality FROM g WHERE key IN (SELECT key FROM own) GROUP BY key")(
    lambda s, d: subspaces.qualities(members_of(s, d), two_dims(s, d), grid_of(s, d).tops, 100, "ndcg_mean").select("key", F.round("quality", 6).alias("quality"))
)


@query("ndcg_at_r", f"{SCORED}, g AS ({GAINS}) SELECT key, CAST(r AS INTEGER) AS r, round(a / b, 6) AS ndcg FROM g WHERE key IN ('maxdisc#4-4&maxtax#4-4', 'nlines#3-3&nparts#3-3')")
def ndcg_at_r(spark, sf_dir):
    tops = grid_of(spark, sf_dir).tops
    subs = two_dims(spark, sf_dir).where(F.array_join("ids", "&").isin("maxdisc#4-4&maxtax#4-4", "nlines#3-3&nparts#3-3"))
    both = subspaces.own_scores(members_of(spark, sf_dir), subs, 100).join(subspaces.union_scores(subs, tops, 100), "key")
    return both.select("key", F.posexplode(quality.ndcg_at(F.col("own"), F.col("union"), 100)).alias("r", "ndcg")).select("key", (F.col("r") + 1).alias("r"), F.round("ndcg", 6).alias("ndcg"))


@query("score_mass_bound", f"{SCORED} SELECT 0 AS below FROM range(1)")
def score_mass_bound(spark, sf_dir):
    """Pairs whose quality lies above their bound: none."""
    tops, subs = grid_of(spark, sf_dir).tops, two_dims(spark, sf_dir)
    q = subspaces.qualities(members_of(spark, sf_dir), subs, tops, 100, "score_mass")
    return q.join(subspaces.score_mass_bound(subs, tops, 100), "key").agg(F.count_if(F.col("quality") > F.col("bound") + 1e-9).cast("int").alias("below"))


query("closure_check", f"{SUB} SELECT 0 AS violations, count(*) AS subspaces FROM keyed")(
    lambda s, d: subspaces.closure_violations(run_of(s, d, PERF, "").subs).agg(F.count("*").cast("int").alias("violations")).join(run_of(s, d, PERF, "").subs.agg(F.count("*").alias("subspaces")))
)
for name, theta, measure in (("subspaces_score", 0.9, "score_mass"), ("subspaces_ndcg", 0.95, "ndcg_mean")):  # pairs have SQL above, score_mass_2d and ndcg_2d
    query(name)(
        lambda s, d, theta=theta, measure=measure: subspaces.grow_scored(members_of(s, d), grid_of(s, d).tops, 100, theta, measure).where("dim > 1").select("dim", F.array_join("ids", "&").alias("key"), F.round("quality", 6).alias("quality"))
    )
query("theta_q_sweep", " UNION ALL ".join(f"SELECT * FROM (WITH RECURSIVE {G}, {sql.subspaces(t)} SELECT {t}::DOUBLE AS theta, count(*) AS subspaces FROM keyed WHERE dim > 1)" for t in (0.51, 0.6, 0.7, 0.8, 0.9, 1.0)))(
    lambda s, d: measures.threshold_sweep(by_ext(s, d), PROFILE_KINDS, "theta_q").select("theta", "subspaces")
)
FIRST = lambda c: dict(list(PROFILE_KINDS.items())[:c])
query("dimension_sweep_counts", " UNION ALL ".join(f"SELECT * FROM (WITH RECURSIVE {sql.profile_grid(kinds=FIRST(c))}, {sql.subspaces(0.51)} SELECT {c} AS dims, (SELECT count(*) FROM present) AS intervals, count(*) AS subspaces FROM keyed WHERE dim > 1)" for c in range(3, 18)))(
    lambda s, d: dimension_counts(s, d)
)


def dimension_counts(spark, sf_dir) -> DataFrame:
    """Intervals and subspaces for the first 3 to 17 attributes, one target whose lists are built once."""
    found = held(spark, sf_dir, "one", lambda: batch.one_list(by_ext(spark, sf_dir), PROFILE_KINDS, 100))
    rows = batch.sweep(found, PROFILE_KINDS, batch.dimension_settings(PROFILE_KINDS))
    return rows.select("dims", F.col("intervals").cast("long").alias("intervals"), F.col("subspaces").cast("long").alias("subspaces"))


@query("attribute_order_invariance", f"{SUB} SELECT 3 AS orders_tried, 1 AS results, count(*) AS subspaces FROM keyed")
def attribute_order_invariance(spark, sf_dir):
    names = list(PROFILE_KINDS)
    p, found = by_ext(spark, sf_dir), None
    for i, order in enumerate((names, names[::-1], names[5:] + names[:5])):
        run = pipeline.grow(pipeline.grid(p, {k: PROFILE_KINDS[k] for k in order}, PERF))
        one = keyed(run.subs).withColumn("run", F.lit(i))
        found = one if found is None else found.unionByName(one)
    per = found.groupBy("run").agg(F.sort_array(F.collect_list("key")).alias("keys"))
    return per.agg(F.count("*").cast("int").alias("orders_tried"), F.count_distinct("keys").cast("int").alias("results"), F.max(F.size("keys")).cast("long").alias("subspaces"))


@query("single_value_attr_noop", f"WITH RECURSIVE {sql.profile_grid(where=chr(115) + 'tatus = ' + chr(39) + 'F' + chr(39))}, {sql.subspaces(0.51)} SELECT count(*) AS subspaces, count(*) FILTER (key LIKE '%status#%') AS with_status FROM keyed")
def single_value_attr_noop(spark, sf_dir):
    run = pipeline.grow(pipeline.grid(by_ext(spark, sf_dir).where("status = 'F'"), PROFILE_KINDS, PERF))
    return keyed(run.subs).agg(F.count("*").alias("subspaces"), F.count_if(F.col("key").contains("status#")).alias("with_status"))


# Stage 4


def cluster_sql(theta_q: float, theta_dom: float, rest: str, score: str = "ext") -> str:
    return f"WITH RECURSIVE {sql.profile_grid(score, theta_dom)}, {sql.subspaces(theta_q)}, {sql.MAXIMAL}, {sql.TOTALS} {rest}"


SHOWN = "SELECT cluster_id, CAST(dim AS INTEGER) AS dim, CAST(hits AS INTEGER) AS hits, label, round(hits / 100.0, 6) AS quality, top10_score FROM cl"
show = lambda c: c.select("cluster_id", "dim", "hits", "label", "quality", "top10_score")
query("clusters_study", cluster_sql(0.7, 0.51, SHOWN))(lambda s, d: show(clusters_alone(s, d, STUDY)[1]))
query("clusters_perf", cluster_sql(0.51, 0.51, SHOWN))(lambda s, d: show(clusters_of(s, d, PERF)[1]))
query("maximal", cluster_sql(0.51, 0.51, "SELECT CAST(dim AS INTEGER) AS dim, count(*) AS n FROM maxi GROUP BY dim"))(lambda s, d: clusters_of(s, d, PERF)[1].groupBy("dim").agg(F.count("*").alias("n")))
COMPARED = f"WITH RECURSIVE {sql.restaurant_grid(sql.components('rests', TASTE))}, {sql.subspaces(0.51)}, {sql.MAXIMAL}"
query("clusters_compare", f"{COMPARED} SELECT key AS cluster_id, CAST(dim AS INTEGER) AS dim, CAST(hits AS INTEGER) AS hits FROM maxi")(lambda s, d: restaurant_clusters(s, d)[1].select("cluster_id", "dim", "hits"))


def restaurant_clusters(spark, sf_dir):
    return held(spark, sf_dir, "restaurants", lambda: pipeline.ranked_clusters(tastes(spark, sf_dir), RESTAURANT_KINDS, COMPARE, engine="maximal"))


ORDER = "ORDER BY top10_score DESC, dim DESC, label"
query("select_score", cluster_sql(0.51, 0.51, f"SELECT cluster_id, CAST(row_number() OVER ({ORDER}) AS INTEGER) AS pick FROM cl QUALIFY pick <= 10"))(lambda s, d: selection.select_by_score(clusters_alone(s, d, PERF)[1]).select("cluster_id", "pick"))
query("more_clusters", cluster_sql(0.51, 0.51, f"SELECT cluster_id, CAST(row_number() OVER ({ORDER}) - 10 AS INTEGER) AS place FROM cl QUALIFY row_number() OVER ({ORDER}) BETWEEN 11 AND 20"))(
    lambda s, d: selection.more_clusters(c := clusters_of(s, d, PERF)[1], selection.select_by_score(c)).select("cluster_id", "place")
)
query("select_disjoint")(lambda s, d: selection.select_disjoint(clusters_of(s, d, PERF)[1]).select("cluster_id", "pick", F.round("worst", 6).alias("worst")))
query("select_diverse")(lambda s, d: selection.select_diverse(clusters_of(s, d, PERF)[1], clusters_of(s, d, PERF)[0].domains)[0].select("cluster_id", "meta_id", "top10_score"))
query("cluster_labels", cluster_sql(0.7, 0.51, "SELECT cluster_id, label FROM cl"))(lambda s, d: clusters_of(s, d, STUDY)[1].select("cluster_id", "label"))
query("cluster_items", f"{cluster_sql(0.7, 0.51, '')[:-1]}, ex AS (SELECT cluster_id, dim, unnest(ids) AS id FROM cl WHERE dim > 1), hit AS (SELECT e.cluster_id, e.dim, c.item_id FROM ex e JOIN coded c ON c.attr = split_part(e.id, '#', 1) AND c.pos BETWEEN CAST(split_part(split_part(e.id, '#', 2), '-', 1) AS INTEGER) AND CAST(split_part(split_part(e.id, '#', 2), '-', 2) AS INTEGER)) SELECT cluster_id, item_id FROM hit GROUP BY cluster_id, item_id, dim HAVING count(*) = dim")(
    lambda s, d: selection.cluster_items(by_ext(s, d), clusters_of(s, d, STUDY)[1].where("dim > 1"), members_of(s, d)).select("cluster_id", "item_id")
)


@query("personas", f"SELECT * FROM ({cluster_sql(0.51, 0.51, 'SELECT 0 AS persona, key FROM maxi WHERE dim > 1')}) UNION ALL SELECT * FROM ({cluster_sql(0.51, 0.51, 'SELECT 1 AS persona, key FROM maxi WHERE dim > 1', '-totalprice')})")
def personas(spark, sf_dir):
    """Two seekers who rank the same items by different attributes see different clusters."""
    out = None
    for i, (name, desc) in enumerate((("ext", True), ("totalprice", False))):
        run, c = pipeline.ranked_clusters(scoring.with_score(profile(spark, sf_dir), scoring.by_attribute(name, desc)), PROFILE_KINDS, PERF, min_dim=2)
        one = c.select(F.lit(i).alias("persona"), F.col("cluster_id").alias("key"))
        out = one if out is None else out.unionByName(one)
    return out


MIXED = {"lang": "unordered", "source": "unordered", "n_chars": "ordered", "quality": "ordered", "toxic": "ordered"}
MIXED_VIEW = "mix AS (SELECT d.doc_id AS item_id, lang, source, n_chars, quality, toxic FROM documents d LEFT JOIN labels l ON l.doc_id = d.doc_id)"


@query("mixed_attributes", f"WITH RECURSIVE {sql.grid('mix', MIXED_VIEW, MIXED, 'n_chars')}, {sql.subspaces(0.51)} {KEYS}")
def mixed_attributes(spark, sf_dir):
    """Clusters over values without order, over counts, and over labels that most items lack."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "lang", "source", "n_chars")
    df = docs.join(table(spark, sf_dir, "labels"), "doc_id", "left").withColumnRenamed("doc_id", "item_id")
    return keyed(pipeline.grow(pipeline.grid(scoring.with_score(df, scoring.by_attribute("n_chars")), MIXED, PERF)).subs)


# Treatments

PICKED = cluster_sql(0.51, 0.51, "")[:-1] + f""", pk AS (SELECT *, CAST(row_number() OVER ({ORDER}) AS INTEGER) AS pick FROM cl QUALIFY pick <= 10),
gi AS (SELECT pick, cluster_id, item_id, score, CAST(row_number() OVER (PARTITION BY cluster_id ORDER BY score DESC, item_id) AS INTEGER) AS pos FROM (SELECT pick, cluster_id, unnest(items) AS item_id FROM pk) JOIN sc USING (item_id))"""
picked = lambda s, d: selection.select_by_score(clusters_of(s, d, PERF)[1])
query("cluster_groups", f"{PICKED} SELECT pick, item_id, score, pos FROM gi WHERE pos <= 10")(lambda s, d: treatments.cluster_groups(picked(s, d), clusters_of(s, d, PERF)[0].tops).select("pick", "item_id", "score", "pos"))
query("cluster_list", f"{PICKED}, tn AS (SELECT *, CASE WHEN pos <= 10 THEN 0 ELSE pos - 10 END AS round FROM gi), f AS (SELECT *, row_number() OVER (PARTITION BY item_id ORDER BY round, pick, pos) AS seen FROM tn QUALIFY seen = 1) SELECT CAST(row_number() OVER (ORDER BY round, pick, pos) AS INTEGER) AS place, pick, item_id, score FROM f QUALIFY place <= 100")(
    lambda s, d: treatments.cluster_list(picked(s, d), clusters_of(s, d, PERF)[0].tops)
)
query("cluster_list_keep_turn")(lambda s, d: treatments.cluster_list(picked(s, d), clusters_of(s, d, PERF)[0].tops, consume=False))
query("fallback", "SELECT CAST(row_number() OVER (ORDER BY o_orderkey) AS INTEGER) AS place, o_orderkey AS item_id, 1.0::DOUBLE AS score, true AS fallback FROM orders WHERE o_orderstatus = 'F' QUALIFY place <= 100")(
    lambda s, d: treatments.with_fallback(scoring.with_score(table(s, d, "orders").where("o_orderstatus = 'F'").withColumnRenamed("o_orderkey", "item_id"), scoring.by_ordinal("o_orderstatus", ["F"])).select("item_id", "score"), None, "cluster_list")
)
query("assign_treatment")(lambda s, d: treatments.assign_treatment(table(s, d, "events").select("user_id").distinct()))

# Study

SEARCH = f"WITH {sql.SEARCHES}"
log = catalog.search_log
query("productive_share", f"{SEARCH} SELECT treatment, count(*) AS searches, count(*) FILTER (productive) AS productive, round(count(*) FILTER (productive) / CAST(count(*) AS DOUBLE), 6) AS share FROM marked GROUP BY treatment")(lambda s, d: study.productive_share(log(s, d)))
query("fave_rates", f"{SEARCH} SELECT treatment, CAST(sum(n_faves) AS BIGINT) AS faves, round(sum(n_faves) / CAST(count(*) AS DOUBLE), 6) AS per_search, round(sum(n_faves) / CAST(count(*) FILTER (productive) AS DOUBLE), 6) AS per_productive FROM marked GROUP BY treatment")(lambda s, d: study.fave_rates(log(s, d)))
query("group_faves", f"{SEARCH}, x AS (SELECT treatment, search_id, unnest(faved_groups) AS grp FROM log) SELECT treatment, CAST(grp AS INTEGER) AS grp, count(*) AS faved, (SELECT count(DISTINCT search_id) FROM x y WHERE y.treatment = x.treatment) AS searches_with FROM x GROUP BY treatment, grp")(lambda s, d: study.group_fave_counts(log(s, d)))
query("study_significance", f"{SEARCH}, s AS (SELECT treatment, count(*)::DOUBLE AS n, (count(*) FILTER (productive))::DOUBLE AS p FROM marked GROUP BY treatment) SELECT l.treatment AS a, r.treatment AS b, round((l.p / l.n - r.p / r.n) / sqrt((l.p + r.p) / (l.n + r.n) * (1 - (l.p + r.p) / (l.n + r.n)) * (1 / l.n + 1 / r.n)), 6) AS z FROM s l JOIN s r ON l.treatment < r.treatment")(lambda s, d: study.study_significance(log(s, d)))
query("group_significance", f"{SEARCH}, s AS (SELECT treatment, count(*)::DOUBLE AS n, count(*) FILTER (len(faved_groups) > 0) AS k FROM log GROUP BY treatment), c AS (SELECT l.treatment AS a, r.treatment AS b, l.k AS with_a, r.k AS with_b, (l.k + r.k) / (l.n + r.n) AS q, l.k / l.n - r.k / r.n AS d, 1 / l.n + 1 / r.n AS v FROM s l JOIN s r ON l.treatment < r.treatment), x AS (SELECT *, CASE WHEN q IN (0, 1) THEN 0 ELSE d / sqrt(q * (1 - q) * v) END AS z FROM c), t AS (SELECT *, abs(z) / sqrt(2) AS y, 1 / (1 + {study.ERFC_P} * abs(z) / sqrt(2)) AS u FROM x) SELECT a, b, with_a, with_b, round(z, 6) AS z, round(({' + '.join(f'{c} * u ** {i + 1}' for i, c in enumerate(study.ERFC))}) * exp(-y * y), 5) AS p FROM t")(lambda s, d: study.group_significance(log(s, d)))
query("study_cube", f"{SEARCH} SELECT treatment, productive, count(*) AS searches, CAST(sum(n_faves) AS BIGINT) AS faves, CAST(grouping(treatment, productive) AS INTEGER) AS gid FROM marked GROUP BY CUBE (treatment, productive)")(lambda s, d: study.study_cube(log(s, d)))

# Density baseline

#: Levels of the SQL twins; the last ones are empty on the given tables, which shows that nothing is left.
LEVELS = 8
UNITS = f"WITH {sql.RESTAURANTS}, {sql.dense(0.03, LEVELS, RESTAURANT_KINDS, 'rests')}"
UNIT_COLUMNS = "SELECT CAST(dim AS INTEGER) AS dim, key, support FROM units"


def rests_of(spark, sf_dir) -> DataFrame:
    """The restaurants, written once in parts for all cores."""
    return held(spark, sf_dir, "rests", lambda: staged(catalog.restaurants(spark, sf_dir).repartition(2 * spark.sparkContext.defaultParallelism), "rests"))


def units_of(spark, sf_dir, theta: float = 0.03, max_dim: int | None = None, attrs=None, df=None):
    def make():
        rows = rests_of(spark, sf_dir) if df is None else df
        members = staged(density.unit_members(rows, density.equi_width(rows, list(attrs or RESTAURANT_KINDS))), "members")
        return members, staged(density.dense_units(members, theta, max_dim), "units")

    return held(spark, sf_dir, f"units {theta} {max_dim} {attrs}", make)


unit_rows = lambda u: u.select("dim", F.array_join("units", "&").alias("key"), "support")
query("dense_units_1d", f"{UNITS} {UNIT_COLUMNS} WHERE dim = 1")(lambda s, d: unit_rows(units_of(s, d)[1].where("dim = 1")))
query("dense_units_all", f"{UNITS} {UNIT_COLUMNS}")(lambda s, d: unit_rows(units_of(s, d)[1]))
query("dense_maximal", f"{UNITS}, k AS (SELECT dim, key, support, string_split(key, '&') AS us FROM units) SELECT CAST(dim AS INTEGER) AS dim, count(*) AS n FROM k a WHERE NOT EXISTS (SELECT 1 FROM k b WHERE b.dim = a.dim + 1 AND list_has_all(b.us, a.us)) GROUP BY dim")(
    lambda s, d: density.maximal_units(units_of(s, d)[1]).groupBy("dim").agg(F.count("*").alias("n"))
)


def all_regions(spark, sf_dir) -> DataFrame:
    return held(spark, sf_dir, "all regions", lambda: staged(density.dense_regions(units_of(spark, sf_dir)[1]), "regions"))


TOUCH = """k AS (SELECT dim, key, list_transform(string_split(key, '&'), lambda x: split_part(x, '#', 1)) AS ns, list_transform(string_split(key, '&'), lambda x: CAST(split_part(x, '#', 2) AS INTEGER)) AS ps FROM units),
t AS (SELECT a.key AS x, b.key AS y FROM k a JOIN k b ON a.ns = b.ns AND list_sum(list_transform(list_zip(a.ps, b.ps), lambda z: abs(z[1] - z[2]))) = 1),
rc AS (SELECT key AS x, key AS y FROM k UNION SELECT rc.x, t.y FROM rc JOIN t ON t.x = rc.y)"""
query("dense_regions", f"{UNITS.replace('WITH', 'WITH RECURSIVE', 1)}, {TOUCH} SELECT x AS key, min(y) AS region FROM rc GROUP BY x")(lambda s, d: all_regions(s, d).select("key", "region"))
query("dense_boxes")(lambda s, d: density.cover_boxes(all_regions(s, d)))
query("dense_pruned_subspaces")(lambda s, d: density.prune_subspaces(units_of(s, d)[1]))
FIVE = ["price", "rtg_a0", "rtg_a1", "rtg_o0", "rtg_o2"]
SCORE_DIM = f" UNION ALL SELECT item_id, 'score', {sql.components('rests', TASTE)} FROM rests"


def scored_units(theta: float, extra: str, max_dim: int | None = None):
    def run(spark, sf_dir):
        df = held(spark, sf_dir, "tasted", lambda: staged(density.with_rank_bins(tasted(spark, sf_dir)), "tasted"))
        return unit_rows(units_of(spark, sf_dir, theta, max_dim, tuple([*FIVE, extra]), df)[1])

    return run


for name, theta in (("dense_score_dim", 0.03), ("dense_score_dim_001", 0.01)):
    query(name, f"WITH {sql.RESTAURANTS}, {sql.dense(theta, 7, dict.fromkeys(FIVE, ''), 'rests', SCORE_DIM)} {UNIT_COLUMNS}")(scored_units(theta, "score"))
query("dense_rank_dim")(scored_units(0.03, "rank_bin"))


THETAS = (0.03, 0.05, 0.1)


@query("dense_theta_sweep", " UNION ALL ".join(f"SELECT * FROM (WITH {sql.RESTAURANTS}, {sql.dense(t, LEVELS, RESTAURANT_KINDS, 'rests')} SELECT {t}::DOUBLE AS theta, count(*) AS units FROM units)" for t in THETAS))
def dense_theta_sweep(spark, sf_dir):
    members = units_of(spark, sf_dir)[0]
    rows = [(t, density.dense_units(members, t).count()) for t in THETAS]
    return spark.createDataFrame(rows, "theta double, units long")


def tastes(spark, sf_dir) -> DataFrame:
    return held(spark, sf_dir, "tastes", lambda: staged(scoring.attribute_rank(rests_of(spark, sf_dir), TASTE), "tasted"))


def line_of(spark, sf_dir) -> float:
    """The least score of the best tenth of the restaurants."""
    return held(spark, sf_dir, "line", lambda: measures.best_line(tastes(spark, sf_dir)))


def our_items(spark, sf_dir) -> DataFrame:
    """Items of our clusters of two dimensions and more."""
    return held(spark, sf_dir, "ours", lambda: staged(restaurant_clusters(spark, sf_dir)[1].where("dim > 1").select("cluster_id", F.explode("items").alias("item_id")), "ours"))


def cells_of(spark, sf_dir) -> DataFrame:
    """Cells of the density grid with the scores of their items."""

    def make():
        return staged(density.scored_cells(units_of(spark, sf_dir)[0], tastes(spark, sf_dir), line_of(spark, sf_dir)), "scored")

    return held(spark, sf_dir, "scored cells", make)


def their_cells(spark, sf_dir) -> DataFrame:
    """Cells of the density regions of two dimensions and more."""
    return held(spark, sf_dir, "theirs", lambda: staged(density.region_cells(cells_of(spark, sf_dir), all_regions(spark, sf_dir).where("dim > 1")), "theirs"))


@query("compare_purity")
def compare_purity(spark, sf_dir):
    """Mean purity, spread and size of clusters by method: ours keep to the best items, dense regions mix them."""
    ours = measures.purity(our_items(spark, sf_dir), tastes(spark, sf_dir), line=line_of(spark, sf_dir))
    theirs = density.region_purity(cells_of(spark, sf_dir), their_cells(spark, sf_dir))
    out = None
    for name, per in (("ranked", ours), ("density", theirs)):
        one = per.agg(F.lit(name).alias("method"), F.count("*").alias("clusters"), F.round(F.avg("purity"), 6).alias("purity"), F.round(F.avg("spread"), 6).alias("spread"), F.round(F.avg("n"), 2).alias("items"))
        out = one if out is None else out.unionByName(one)
    return out


query("compare_redundancy")(lambda s, d: measures.redundancy(our_items(s, d)).agg(F.count("*").alias("pairs"), F.round(F.avg("jaccard"), 4).alias("mean"), F.max("jaccard").alias("most")))


@query("compare_coverage")
def compare_coverage(spark, sf_dir):
    """Items that any cluster holds, and their share, by method."""
    df, cells = tastes(spark, sf_dir), cells_of(spark, sf_dir)
    theirs = density.covered_items(cells, their_cells(spark, sf_dir)).join(df.agg(F.count("*").alias("total"))).select("covered", F.round(F.col("covered") / F.col("total"), 6).alias("share"))
    return measures.coverage(our_items(spark, sf_dir), df).withColumn("method", F.lit("ranked")).unionByName(theirs.withColumn("method", F.lit("density")))


for name, taste in (("compare_taste3", TASTE3), ("compare_taste7", TASTE7)):
    query(name, f"WITH RECURSIVE {sql.restaurant_grid(sql.components('rests', taste))}, {sql.subspaces(0.51)} SELECT CAST(dim AS INTEGER) AS dim, count(*) AS n FROM keyed GROUP BY dim")(
        lambda s, d, taste=taste: pipeline.grow(pipeline.grid(staged(tasted(s, d, taste), "tasted"), RESTAURANT_KINDS, COMPARE)).subs.groupBy("dim").agg(F.count("*").alias("n"))
    )


@query("compare_listing")
def compare_listing(spark, sf_dir):
    """Our clusters by total score beside the density baseline's boxes by items, the ten leading ones of each."""
    ours = restaurant_clusters(spark, sf_dir)[1].where("dim > 1").select("label", "dim", F.col("hits").alias("items"), F.col("top10_score").alias("lead"))
    boxes = held(spark, sf_dir, "boxes", lambda: staged(density.cover_boxes(all_regions(spark, sf_dir)), "boxes"))
    theirs = boxes.where(F.col("subspace").contains("&")).select(F.col("box").alias("label"), F.size(F.split("subspace", "&")).alias("dim"), F.col("n_items").alias("items"), F.col("n_items").cast("double").alias("lead"))
    return measures.listing({"ranked": ours, "density": theirs})


@query("dense_region_sweep")
def dense_region_sweep(spark, sf_dir):
    """(theta, units, regions, purity, spread): as the threshold of density moves, how many regions there are and how they mix good and bad items."""
    members, cells = units_of(spark, sf_dir)[0], cells_of(spark, sf_dir)
    out = None
    for t in (0.03, 0.05, 0.1):
        units = units_of(spark, sf_dir)[1] if t == 0.03 else staged(density.dense_units(members, t), "units")
        regions = all_regions(spark, sf_dir) if t == 0.03 else staged(density.dense_regions(units), "regions")
        inside = their_cells(spark, sf_dir) if t == 0.03 else density.region_cells(cells, regions.where("dim > 1"))
        per = density.region_purity(cells, inside)
        counts = regions.agg(F.count("*").alias("units"), F.count_distinct("dim", "region").alias("regions"))
        one = counts.join(per.agg(F.round(F.avg("purity"), 6).alias("purity"), F.round(F.avg("spread"), 6).alias("spread"))).select(F.lit(t).alias("theta"), "units", "regions", "purity", "spread")
        out = one if out is None else out.unionByName(one)
    return out


query("kmeans_items")(lambda s, d: density.kmeans_items(by_ext(s, d), ["totalprice", "acctbal", "qty", "ext"]).groupBy("grp").agg(F.count("*").alias("n"), F.round(F.max("score") - F.min("score"), 2).alias("spread")))


@query("combination_example", "WITH b AS (SELECT r_name AS a, c_mktsegment AS s, o_orderstatus AS t, max(o_orderkey) AS item_id FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ALL) SELECT count(*) AS items FROM b")
def combination_example(spark, sf_dir):
    """One item for each combination of values: the input on which the number of subspaces grows exponentially."""
    p = profile(spark, sf_dir)
    return p.groupBy("region", "segment", "status").agg(F.max("item_id")).agg(F.count("*").alias("items"))


EXAMPLE = "b AS (SELECT r_name AS region, c_mktsegment AS segment, o_orderstatus AS status, max(o_orderkey) AS item_id FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey WHERE EXISTS (SELECT 1 FROM lineitem JOIN part ON l_partkey = p_partkey WHERE l_orderkey = o_orderkey) GROUP BY ALL)"


@query("exhaustive_example", f"WITH {EXAMPLE}, v AS (SELECT item_id, unnest([region, segment, status]) AS value, unnest(['region', 'segment', 'status']) AS attr FROM b), iv AS (SELECT attr, attr || '#' || p || '-' || p AS id, max(item_id) AS best FROM (SELECT *, dense_rank() OVER (PARTITION BY attr ORDER BY value) - 1 AS p FROM v) GROUP BY attr, p) SELECT 1 AS dim, id AS key, 1 AS hits FROM iv UNION ALL SELECT 2, x.id || '&' || y.id, 1 FROM iv x JOIN iv y ON x.attr < y.attr AND x.best = y.best UNION ALL SELECT 3, x.id || '&' || y.id || '&' || z.id, 1 FROM iv x JOIN iv y ON x.attr < y.attr AND x.best = y.best JOIN iv z ON y.attr < z.attr AND z.best = x.best")
def exhaustive_example(spark, sf_dir):
    """One item for each combination of values, lists of one item: every choice of intervals is looked at, and those that agree on the best item stay."""
    p = spread(spark, sf_dir).groupBy("region", "segment", "status").agg(F.max("item_id").alias("item_id")).withColumn("score", F.col("item_id").cast("double"))
    run = pipeline.grid(staged(p, "combinations"), dict.fromkeys(("region", "segment", "status"), "unordered"), Preset(0.51, 0.51, n_top=1))
    return keyed(subspaces.exhaustive_subspaces(run.tops, 1, 0.51))


CUT, BANDS = 4500.0, [("age", "-acctbal"), ("mixed", "0.3 * acctbal + 0.7 * nation * 400"), ("free", "custkey * 7919 % 10007")]


@query("dominance_customer", " UNION ALL ".join(f"SELECT '{n}' AS ranker, round(count(*) FILTER (acctbal < {CUT}) / 10.0, 6) AS left_share, round(count(*) FILTER (acctbal >= {CUT}) / 10.0, 6) AS right_share FROM (SELECT acctbal, rank() OVER (ORDER BY s DESC) AS rk FROM (SELECT acctbal, CAST({e} AS DOUBLE) AS s FROM (SELECT c_acctbal AS acctbal, c_nationkey AS nation, c_custkey AS custkey FROM customer))) WHERE rk <= 10" for n, e in BANDS))
def dominance_customer(spark, sf_dir):
    """How much of the joint list of two neighbouring bands of balances each band supplies, under three rankers."""
    base = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("item_id"), F.col("c_custkey").alias("custkey"), F.col("c_acctbal").alias("acctbal"), F.col("c_nationkey").alias("nation"))
    out = None
    for name, text in BANDS:
        df = staged(scoring.with_score(base, F.expr(text)), "bands")
        dom = buckets.attr_domains(df, {"acctbal": "ordered"}, mode="cuts", cuts={"acctbal": [CUT]})
        split = intervals.splits(intervals.span_lists(buckets.bucket_top_lists(df, dom, 10), dom, 10), 0.51, 10)
        one = intervals.dominance_pairs(split, 10).select(F.lit(name).alias("ranker"), "left_share", "right_share")
        out = one if out is None else out.unionByName(one)
    return out


@query("io_bytes")
def io_bytes(spark, sf_dir):
    """Bytes scanned and shuffled by the stages of one run, each a part of the work from a cold start."""
    from rankscope.plans.explain import io_bytes as measured

    rows, keep = [], {}
    steps = {
        "profile": lambda: keep.update(p=staged(profile(spark, sf_dir), "profile")),
        "stages 1 and 2": lambda: keep.update(run=pipeline.grid(scoring.with_score(keep["p"], scoring.by_attribute("ext")), PROFILE_KINDS, PERF)),
        "stage 3": lambda: pipeline.grow(keep["run"]),
    }
    for name, step in steps.items():
        got = measured(spark, step)
        rows.append((name, got["scanned"], got["shuffled"], got["fetched"]))
    return spark.createDataFrame(rows, "step string, scanned long, shuffled long, fetched long")


@query("stage_times")
def stage_times(spark, sf_dir):
    """Milliseconds of the stages over the hundred targets, all dimensions. Stage 1 runs for all at once and is shared out by targets."""
    found = batch_of(spark, sf_dir)
    return measures.summary(staged(batch.batch_times(found, batch.many_subspaces(found, PROFILE_KINDS)), "times"))


@query("completion_curve")
def completion_curve(spark, sf_dir):
    """Share of targets done within each total."""
    found = batch_of(spark, sf_dir)
    return measures.completion_curve(batch.batch_times(found, batch.many_subspaces(found, PROFILE_KINDS, rows=False)))


def swept(settings: list[batch.Setting]) -> Query:
    return lambda s, d: batch.sweep(batch.narrowed(batch_of(s, d)), PROFILE_KINDS, settings)


#: Stage 3 as thresholds move and as attributes are added, over the targets with at least 1,107 matches.
query("theta_dom_times")(swept([s for s in batch.threshold_settings() if not s.whole]))
query("theta_q_times")(swept([s for s in batch.threshold_settings() if s.whole]))
query("dimension_times")(swept(batch.dimension_settings(PROFILE_KINDS)))


@query("dimension_fit")
def dimension_fit(spark, sf_dir):
    """How well a line and a parabola over the number of attributes describe stage 3: r2 of each."""
    return measures.polynomial_fit(batch.sweep(batch.narrowed(batch_of(spark, sf_dir)), PROFILE_KINDS, batch.dimension_settings(PROFILE_KINDS)), "dims", "ms3")


@query("stage1_fit")
def stage1_fit(spark, sf_dir):
    """Stage 1 over matches, each target on its own: slope, intercept and r2 over ten targets of spread sizes."""
    return measures.linear_fit(spark.createDataFrame(single_targets(spark, sf_dir, 10), "target_id int, matches long, stage string, ms double"))


def single_targets(spark: SparkSession, sf_dir: str, n: int) -> list[tuple[int, int, str, float]]:
    """Stage times of n targets, spread over the sizes there are, each run alone through the same code."""
    p = spread(spark, sf_dir)
    sizes = sorted((r.matches, r.target_id) for r in targets.target_sizes(p).where("matches > 0").collect())  # one row a target
    chosen, values = {sizes[i * (len(sizes) - 1) // max(n - 1, 1)][1] for i in range(n)}, targets.attribute_values(p)
    out = []
    for t in (t for t in targets.targets() if t.target_id in chosen):
        found = batch.many_lists(p, PROFILE_KINDS, [t], values=values, sample=0.0)
        out += [(r.target_id, r.matches, r.stage, r.ms) for r in batch.batch_times(found, batch.many_subspaces(found, PROFILE_KINDS, rows=False)).collect()]
    return out


@query("selection_times")
def selection_times(spark, sf_dir):
    """Stage 4: milliseconds and iterations of the choice among clusters, by way of choosing."""
    return measures.selection_times(*clusters_of(spark, sf_dir, PERF))
