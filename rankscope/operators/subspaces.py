"""Stage 3: growing subspaces level by level from the intervals' best-N lists.

Under overlap the items on which a subspace and all its intervals agree are just those that all
interval lists share: an item's rank in the subspace is no worse than in any of its intervals.
So growth is a search for interval sets of different attributes with enough common items, and
needs no D. The measures of score and rank need the subspace's own best scores; a bound from
the lists alone drops most candidates, and the rest read D from the top of the ranking down.
"""

from __future__ import annotations

from pyspark import cloudpickle
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

import rankscope
from rankscope.functions.quality import LOG2_RANK, NDCG_MEAN, OVERLAP, SCORE_MASS, check_threshold, ndcg_mean, need, score_mass
from rankscope.operators.buckets import Domain
from rankscope.plans.staging import staged

# Kernels travel with the task, so executors need no copy of this package.
cloudpickle.register_pickle_by_value(rankscope)

SCHEMA = "dim int, ids array<string>, last_attr string, items array<bigint>, hits int"


def level_one(lists: DataFrame, n: int, theta: float, level1: str = "trivial") -> DataFrame:
    """Intervals as subspaces of one dimension; strict drops those whose own list is short of theta."""
    one = lists.groupBy("id", "attr").agg(F.sort_array(F.collect_set("item_id")).alias("items"))
    out = one.select(F.lit(1).alias("dim"), F.array("id").alias("ids"), F.col("attr").alias("last_attr"), "items", F.size("items").alias("hits"))
    return out.where(F.col("hits") >= need(theta, n)) if level1 == "strict" else out


def candidates_by_items(lists: DataFrame, least: int) -> DataFrame:
    """Level two: pairs of intervals of different attributes that share at least `least` items, counted over items."""
    rows = lists.select("item_id", "id", "attr")
    other = rows.select("item_id", F.col("id").alias("id2"), F.col("attr").alias("attr2"))
    pairs = rows.join(other, "item_id").where(F.col("attr") < F.col("attr2"))
    found = pairs.groupBy("id", "id2", "attr2").agg(F.count("*").alias("n"), F.sort_array(F.collect_list("item_id")).alias("items")).where(F.col("n") >= least)
    return found.select(F.lit(2).alias("dim"), F.array("id", "id2").alias("ids"), F.col("attr2").alias("last_attr"), "items", F.col("n").cast("int").alias("hits"))


def candidates(level: DataFrame) -> DataFrame:
    """Pairs of one level that differ in the last interval alone, the attributes in order; items are those both have."""
    prefix = F.array_join(F.slice("ids", 1, F.size("ids") - 1), "&")
    a = level.withColumn("prefix", prefix)
    b = level.select(prefix.alias("prefix"), F.col("last_attr").alias("attr2"), F.element_at("ids", -1).alias("id2"), F.col("items").alias("items2"))
    both = a.join(b, "prefix").where(F.col("last_attr") < F.col("attr2"))
    items = F.array_intersect("items", "items2")
    return both.select((F.col("dim") + 1).alias("dim"), F.concat("ids", F.array("id2")).alias("ids"), F.col("attr2").alias("last_attr"), items.alias("items")).withColumn("hits", F.size("items"))


def subset_prune(cands: DataFrame, level: DataFrame) -> DataFrame:
    """Candidates all of whose subsets one smaller are in level."""
    k = cands.withColumn("key", F.array_join("ids", "&")).withColumn("drop", F.explode(F.sequence(F.lit(0), F.size("ids") - 1)))
    rest = F.array_join(F.filter("ids", lambda x, i: i != F.col("drop")), "&")
    held = k.withColumn("sub", rest).join(level.select(F.array_join("ids", "&").alias("sub")), "sub")
    whole = held.groupBy("key").agg(F.count("*").alias("m"), F.first("dim").alias("d")).where("m = d").select("key")
    return cands.withColumn("key", F.array_join("ids", "&")).join(whole, "key", "left_semi").drop("key")


def one_match_each(pairs: DataFrame) -> DataFrame:
    """Early stop at one partner for each interval and other attribute: right only among disjoint intervals with lists free of ties."""
    from pyspark.sql import Window

    w = Window.partitionBy(F.element_at("ids", 1), "last_attr").orderBy(F.desc("hits"), F.element_at("ids", 2))
    return pairs.withColumn("_r", F.row_number().over(w)).where("_r = 1").drop("_r")


def grow_subspaces(lists: DataFrame, n: int, theta: float, max_dim: int | None = None, level1: str = "trivial", prune: bool = False, early_stop: str = "off", max_level_rows: int = 5_000_000, engine: str = "join") -> DataFrame:
    """All subspaces under overlap, level 1 included. A level over max_level_rows is an error, never cut short.

    engine 'fp' mines the same sets as frequent sets of intervals over items, 'topdown' starts
    from the intervals each item is listed in; both give what 'join' gives. 'maximal' gives only
    those that no other includes, without holding the rest.
    """
    check_threshold(theta, "theta_q")
    least = need(theta, n)
    first = level_one(lists, n, theta, level1)
    if engine == "fp":
        return first.unionByName(fp_subspaces(lists, least, max_dim))
    if engine == "topdown":
        return first.unionByName(topdown_subspaces(lists, least, max_dim))
    if engine == "maximal":
        if max_dim is not None or level1 != "trivial":
            raise ValueError("the maximal subspaces are those of all dimensions and of all intervals")
        return staged(maximal_subspaces(lists, least, max_level_rows), "maximal")
    out, dim = first, 1
    level = None
    while max_dim is None or dim < max_dim:
        if level is None:
            new = candidates_by_items(lists, least)
            if early_stop == "disjoint":
                new = one_match_each(new)
        else:
            new = candidates(level).where(F.col("hits") >= least)
            if prune:
                new = subset_prune(new, level)
        level = staged(new, f"level{dim + 1}")
        rows = level.limit(max_level_rows + 1).count()
        if not rows:
            break
        if rows > max_level_rows:
            raise ValueError(f"level {dim + 1} has over {max_level_rows} subspaces; raise theta_q, leave out whole domains, or set max_dim")
        out, dim = out.unionByName(level), dim + 1
    return out


def maximal_subspaces(lists: DataFrame, least: int, most: int = 5_000_000, parts: int = 16) -> DataFrame:
    """The subspaces that no other includes, by a search in depth over lists as bits; copies of items make sets of
    many dimensions, whose subsets are passed but not kept. A task takes the sets that begin with some of the intervals.

    Over most of them in a task are an error. Each task holds all lists, which are at most attributes x buckets^2 x N rows and ties.
    """

    def kernel(table):
        import pyarrow as pa

        part, held = table.column("part")[0].as_py(), {}
        for i, a, x in zip(*(table.column(c).to_pylist() for c in ("id", "attr", "item_id")), strict=True):
            held.setdefault((a, i), set()).add(x)
        names = sorted(held)
        items = sorted(set().union(*held.values()))
        bit = {x: n for n, x in enumerate(items)}
        masks = [sum(1 << bit[x] for x in held[k]) for k in names]
        partners = [[j for j in range(len(names)) if names[j][0] != names[i][0] and (masks[i] & masks[j]).bit_count() >= least] for i in range(len(names))]
        todo = [((i,), masks[i], [j for j in partners[i] if names[j][0] > names[i][0]]) for i in range(part, len(names), parts)]
        out = []
        while todo:
            key, mask, after = todo.pop()
            more = [(j, both) for j in after if (both := mask & masks[j]).bit_count() >= least]
            for k, (j, both) in enumerate(more):
                todo.append(((*key, j), both, [p for p, _ in more[k + 1 :] if names[p][0] != names[j][0]]))
            if not more:
                attrs = {names[i][0] for i in key}
                if not any(names[j][0] not in attrs and (mask & masks[j]).bit_count() >= least for j in partners[key[0]]):
                    out.append((key, mask))
                    if len(out) > most:
                        raise ValueError(f"over {most} maximal subspaces of {len(names)} intervals; raise theta_q or leave out whole domains")
        bits = [[items[n] for n, b in enumerate(reversed(bin(m)[2:])) if b == "1"] for _, m in out]
        cols = [[len(k) for k, _ in out], [[names[i][1] for i in k] for k, _ in out], [names[k[-1]][0] for k, _ in out], bits, [len(b) for b in bits]]
        types = (pa.int32(), pa.list_(pa.string()), pa.string(), pa.list_(pa.int64()), pa.int32())
        return pa.table([pa.array(c, ty) for c, ty in zip(cols, types, strict=True)], names=["dim", "ids", "last_attr", "items", "hits"])

    rows = lists.select("id", "attr", F.col("item_id").cast("long").alias("item_id"), F.explode(F.sequence(F.lit(0), F.lit(parts - 1))).alias("part"))
    return rows.groupBy("part").applyInArrow(kernel, SCHEMA)


def fp_subspaces(lists: DataFrame, least: int, max_dim: int | None = None) -> DataFrame:
    """Subspaces of two dimensions and more by frequent-pattern mining: an item is a transaction of the intervals that list it."""
    from pyspark.ml.fpm import FPGrowth

    baskets = lists.groupBy("item_id").agg(F.collect_set("id").alias("ids"))
    total = baskets.count()
    if not total:
        return lists.sparkSession.createDataFrame([], SCHEMA)
    model = FPGrowth(itemsCol="ids", minSupport=max(least - 0.5, 0.5) / total).fit(baskets)
    attrs = lambda c: F.transform(c, lambda x: F.split_part(x, F.lit("#"), F.lit(1)))
    sets = model.freqItemsets.where(F.size("items") >= 2).where(F.size(F.array_distinct(attrs(F.col("items")))) == F.size("items"))
    if max_dim:
        sets = sets.where(F.size("items") <= max_dim)
    by_attr = F.transform(F.array_sort(F.transform("items", lambda x: F.struct(F.split_part(x, F.lit("#"), F.lit(1)).alias("a"), x.alias("x")))), lambda s: s["x"])
    sets = staged(sets.select(by_attr.alias("ids"), F.col("freq").cast("int").alias("hits")), "fp")
    held = baskets.select("item_id", F.explode("ids").alias("first"), "ids").withColumnRenamed("ids", "has")
    rows = sets.withColumn("first", F.element_at("ids", 1)).join(held, "first").where(F.size(F.array_except("ids", "has")) == 0)
    items = rows.groupBy("ids", "hits").agg(F.sort_array(F.collect_list("item_id")).alias("items"))
    return items.select(F.size("ids").alias("dim"), "ids", F.split_part(F.element_at("ids", -1), F.lit("#"), F.lit(1)).alias("last_attr"), "items", "hits")


def topdown_subspaces(lists: DataFrame, least: int, max_dim: int | None = None, max_attrs: int = 12) -> DataFrame:
    """The same from above: every choice of intervals of an item's set is counted at once. Exponential in attributes, so guarded."""
    n = lists.select("attr").distinct().count()
    if n > max_attrs:
        raise ValueError(f"top-down search over {n} attributes; at most {max_attrs}")
    per = lists.groupBy("item_id", "attr").agg(F.collect_set("id").alias("ids")).groupBy("item_id").agg(F.array_sort(F.collect_list(F.struct("attr", "ids"))).alias("sets"))
    start = F.array(F.array().cast("array<string>"))
    grown = F.aggregate("sets", start, lambda acc, s: F.concat(acc, F.flatten(F.transform(acc, lambda c: F.transform(s["ids"], lambda i: F.concat(c, F.array(i)))))))
    rows = per.select("item_id", F.explode(grown).alias("ids")).where(F.size("ids") >= 2)
    if max_dim:
        rows = rows.where(F.size("ids") <= max_dim)
    found = rows.groupBy("ids").agg(F.sort_array(F.collect_list("item_id")).alias("items")).where(F.size("items") >= least)
    return found.select(F.size("ids").alias("dim"), "ids", F.split_part(F.element_at("ids", -1), F.lit("#"), F.lit(1)).alias("last_attr"), "items", F.size("items").alias("hits"))


def exhaustive_subspaces(lists: DataFrame, n: int, theta: float, most: int = 2_000_000) -> DataFrame:
    """Every choice of one interval of each of some attributes, counted, and only then cut to those that reach theta: the worst case that growth avoids.

    Over most choices of one size is an error.
    """
    check_threshold(theta, "theta_q")
    level = level_one(lists, n, theta)
    out, dim = level, 1
    while True:
        level, dim = staged(candidates(level), f"every{dim + 1}"), dim + 1
        rows = level.limit(most + 1).count()
        if not rows:
            return out
        if rows > most:
            raise ValueError(f"over {most} choices of {dim} intervals; exhaustive search is for few attributes")
        out = out.unionByName(level.where(F.col("hits") >= need(theta, n)))


def memberships(df: DataFrame, domains: list[Domain], present: DataFrame) -> DataFrame:
    """(item_id, score, has): the present intervals that each item of D lies in."""
    rows = present.select("attr", "lo", "hi").collect()  # at most attributes x buckets squared
    by = {d.attr: d for d in domains}
    parts: list[Column] = []
    for d in domains:
        p = by[d.attr].position()
        parts += [F.when(p.between(r.lo, r.hi), F.lit(f"{r.attr}#{r.lo}-{r.hi}")) for r in rows if r.attr == d.attr]
    return df.select("item_id", "score", F.array_compact(F.array(*parts)).alias("has"))


#: Subspaces that are sent to every task; more are dealt out by an interval of theirs, each hot one over SALTS parts.
SENT, SALTS = 50_000, 32


def met(members: DataFrame, subs: DataFrame, *names: str) -> DataFrame:
    """(names of subs, item_id, score): the items of D that lie in all intervals of a subspace; subs has ids.

    An interval may hold most of D. Few subspaces go to the rows, so that D is not moved; many
    meet the rows in parts of each interval.
    """
    keyed = subs.select(*names, F.col("ids").alias("want"), F.element_at("ids", 1).alias("first"))
    rows = members.select("item_id", "score", "has", F.explode("has").alias("first"))
    if keyed.limit(SENT + 1).count() <= SENT:
        both = rows.join(F.broadcast(keyed), "first")
    else:
        salted = keyed.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
        both = rows.withColumn("salt", F.pmod(F.xxhash64("item_id"), F.lit(SALTS)).cast("int")).join(salted, ["first", "salt"])
    return both.where(F.size(F.array_except("want", "has")) == 0).select(*names, "item_id", "score")


def subspace_top(members: DataFrame, subs: DataFrame, n: int) -> DataFrame:
    """(ids, item_id, score, rk): best-N list of each subspace from D itself."""
    from rankscope.operators.top import top_n

    return top_n(met(members, subs.withColumn("key", F.array_join("ids", "&")), "key"), ["key"], n)


def placed_top(df: DataFrame, domains: list[Domain], subs: DataFrame, n: int) -> DataFrame:
    """(key, item_id, score, rk): best-N list of each subspace from D itself, ties of the last rank included.

    A task sorts some rows by score, turns each interval into bits over them, and keeps what can be
    in a subspace's list; only that is shuffled. Over SENT subspaces are an error, as all tasks get them.
    """
    from rankscope.operators.top import top_n

    asked = [tuple(r.ids) for r in subs.select("ids").limit(SENT + 1).collect()]
    if len(asked) > SENT:
        raise ValueError(f"over {SENT} subspaces; use subspace_top")
    attrs = [d.attr for d in domains]

    def ends(name):
        attr, span = name.split("#")
        return attrs.index(attr), *map(int, span.split("-"))

    names = sorted({x for ids in asked for x in ids})
    spans, number = [ends(x) for x in names], {x: i for i, x in enumerate(names)}
    wanted = [[number[x] for x in ids] for ids in asked]

    def cut(batches):
        import numpy as np
        import pyarrow as pa

        held = {}

        def best(rows):
            ids = rows.column(0).to_numpy()
            scores = rows.column(1).to_numpy()
            order = np.argsort(-scores, kind="stable")
            ids, falling = ids[order], -scores[order]
            places = [rows.column(i + 2).to_numpy()[order] for i in range(len(attrs))]
            bits = [np.packbits((places[a] >= lo) & (places[a] <= hi)) for a, lo, hi in spans]
            for k, parts in enumerate(wanted):
                both = bits[parts[0]]
                for p in parts[1:]:
                    both = both & bits[p]
                old = held.get(k)
                if old is not None and len(old[0]) >= n:  # rows below the n-th best so far are not asked for
                    both = both[: (np.searchsorted(falling, old[0][n - 1], "right") + 7) // 8]
                full = np.flatnonzero(both)
                if not len(full):
                    continue
                at = places_of(both, full[:n])
                if len(full) > n:  # n bytes with bits hold n rows; their ties follow
                    at = places_of(both, full[full * 8 < np.searchsorted(falling, falling[at[n - 1]], "right")])
                s, i = falling[at], ids[at]
                if old is not None:
                    s, i = np.concatenate((old[0], s)), np.concatenate((old[1], i))
                    o = np.argsort(s, kind="stable")
                    s, i = s[o], i[o]
                if len(s) > n:
                    last = np.searchsorted(s, s[n - 1], "right")
                    s, i = s[:last], i[:last]
                held[k] = (s, i)

        def places_of(both, full):
            return (full[:, None] * 8 + np.arange(8))[np.unpackbits(both[full]).reshape(-1, 8) > 0]

        some, size = [], 0
        for b in batches:
            some.append(b)
            size += b.num_rows
            if size >= 100_000:
                best(pa.Table.from_batches(some))
                some, size = [], 0
        if size:
            best(pa.Table.from_batches(some))
        for k, (s, i) in held.items():
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(s), k), pa.int32()), pa.array(i, pa.int64()), pa.array(-s, pa.float64())], names=["sub", "item_id", "score"])

    least = F.coalesce(F.col("score").cast("double"), F.lit(float("-inf")))
    rows = df.select(F.col("item_id").cast("long").alias("item_id"), least.alias("score"), *[F.coalesce(d.position(), F.lit(-1)).cast("short").alias(f"p{i}") for i, d in enumerate(domains)])
    found = top_n(rows.mapInArrow(cut, "sub int, item_id long, score double"), ["sub"], n)
    keys = df.sparkSession.createDataFrame([(i, "&".join(ids)) for i, ids in enumerate(asked)], "sub int, key string")
    return found.join(F.broadcast(keys), "sub").select("key", "item_id", "score", "rk")


def overlap_literal(members: DataFrame, subs: DataFrame, lists: DataFrame, n: int) -> DataFrame:
    """(key, hits): items of the subspace's own list that all interval lists have too, as the measure is worded."""
    return agreed_in(subspace_top(members, subs, n), subs, lists)


def overlap_placed(df: DataFrame, domains: list[Domain], subs: DataFrame, lists: DataFrame, n: int) -> DataFrame:
    """The same from D and its domains, for up to SENT subspaces, by bits of whole columns."""
    return agreed_in(placed_top(df, domains, subs, n), subs, lists)


def agreed_in(top: DataFrame, subs: DataFrame, lists: DataFrame) -> DataFrame:
    """(key, hits): items of top, the subspaces' own lists, that all interval lists have."""
    top = top.select("key", "item_id")
    per = subs.select(F.array_join("ids", "&").alias("key"), "dim", F.explode("ids").alias("id")).join(lists.select("id", "item_id"), "id")
    agreed = per.groupBy("key", "dim", "item_id").agg(F.count("*").alias("m")).where("m = dim")
    return agreed.join(top, ["key", "item_id"]).groupBy("key").agg(F.count("*").cast("int").alias("hits"))


def union_scores(subs: DataFrame, lists: DataFrame, n: int) -> DataFrame:
    """(key, union): the n best scores among the distinct items of a subspace's intervals, falling; all of them stand in the lists."""
    rows = subs.select(F.array_join("ids", "&").alias("key"), F.explode("ids").alias("id")).join(lists.select("id", "item_id", "score"), "id")
    one = rows.groupBy("key", "item_id").agg(F.max("score").alias("score"))
    return one.groupBy("key").agg(F.slice(F.reverse(F.array_sort(F.collect_list("score"))), 1, n).alias("union"))


def own_scores(members: DataFrame, subs: DataFrame, n: int, factor: int = 8, start: int = 16) -> DataFrame:
    """(key, own): the n best scores of each subspace, falling. Reads D from the top of the ranking down.

    A subspace with n items above the line is settled by them; the line falls geometrically for
    the others, and the last round has none.
    """
    out, rest, reach = None, subs.select("ids").withColumn("key", F.array_join("ids", "&")), start
    total = members.count()
    while True:
        last = reach * n >= total
        line = None if last else members.agg(F.percentile_approx("score", 1 - reach * n / total, 10000)).first()[0]
        part = members if last else members.where(F.col("score") >= line)
        from rankscope.operators.top import top_n

        best = top_n(met(part, rest, "key"), ["key"], n, "strict")  # no array is longer than n
        got = staged(best.groupBy("key").agg(F.reverse(F.array_sort(F.collect_list("score"))).alias("own")), "own")
        if last:
            return got if out is None else out.unionByName(got)
        done = got.where(F.size("own") >= n)
        out = done if out is None else out.unionByName(done)
        rest = staged(rest.join(done, "key", "left_anti"), "rest")
        if rest.isEmpty():
            return out
        reach *= factor


def score_mass_bound(subs: DataFrame, lists: DataFrame, n: int) -> DataFrame:
    """(key, bound): no subspace's score mass lies above; from the lists alone.

    Items not listed everywhere score at most the worst listed score of some full interval.
    """
    per = subs.select(F.array_join("ids", "&").alias("key"), "dim", F.explode("ids").alias("id")).join(lists.select("id", "item_id", "score"), "id")
    agreed = per.groupBy("key", "dim", "item_id").agg(F.count("*").alias("m"), F.max("score").alias("score")).where("m = dim").groupBy("key").agg(F.slice(F.reverse(F.array_sort(F.collect_list("score"))), 1, n).alias("agreed"))
    tails = lists.groupBy("id").agg(F.count("*").alias("c"), F.min("score").alias("tau")).select("id", F.when(F.col("c") >= n, F.col("tau")).alias("tau"))
    line = subs.select(F.array_join("ids", "&").alias("key"), F.explode("ids").alias("id")).join(tails, "id").groupBy("key").agg(F.coalesce(F.max("tau"), F.lit(0.0)).alias("tau"))
    both = union_scores(subs, lists, n).join(line, "key").join(agreed, "key", "left")
    total = lambda c: F.aggregate(c, F.lit(0.0), lambda s, x: s + x)
    held = F.coalesce("agreed", F.array().cast("array<double>"))
    top = total(held) + F.greatest(F.lit(0), F.lit(n) - F.size(held)) * F.col("tau")
    return both.select("key", F.when(total(F.col("union")) == 0, 1.0).otherwise(top / total(F.col("union"))).alias("bound"))


def qualities(members: DataFrame, subs: DataFrame, lists: DataFrame, n: int, measure: str, kind: str = LOG2_RANK) -> DataFrame:
    """(key, quality) of subspaces under a measure of score; a subspace without items has no row."""
    both = own_scores(members, subs, n).join(union_scores(subs, lists, n), "key")
    value = score_mass(F.col("own"), F.col("union"), n) if measure == SCORE_MASS else ndcg_mean(F.col("own"), F.col("union"), n, kind)
    return both.select("key", value.alias("quality"))


def pairs_of(lists: DataFrame) -> DataFrame:
    """Every pair of intervals of two attributes: metadata of at most the square of the intervals."""
    one = lists.select("id", "attr").distinct()
    other = one.select(F.col("id").alias("id2"), F.col("attr").alias("attr2"))
    return one.join(other, F.col("attr") < F.col("attr2")).select(F.lit(2).alias("dim"), F.array("id", "id2").alias("ids"), F.col("attr2").alias("last_attr"))


def grow_scored(members: DataFrame, lists: DataFrame, n: int, theta: float, measure: str, max_dim: int | None = None, kind: str = LOG2_RANK, max_level_rows: int = 1_000_000) -> DataFrame:
    """(dim, ids, last_attr, quality) under score_mass or ndcg_mean; needs scores of at least 0."""
    check_threshold(theta, "theta_q")
    if measure not in (SCORE_MASS, NDCG_MEAN):
        raise ValueError(f"{measure} is no measure of scores; {OVERLAP} needs none")
    if members.agg(F.min("score")).first()[0] is not None and members.agg(F.min("score")).first()[0] < 0:
        raise ValueError("measures of score need scores of at least 0; shift them")
    out = lists.select("id", "attr").distinct().select(F.lit(1).alias("dim"), F.array("id").alias("ids"), F.col("attr").alias("last_attr"), F.lit(1.0).alias("quality"))
    level, dim = None, 1
    while max_dim is None or dim < max_dim:
        if level is None:
            cands = pairs_of(lists)
        else:
            lean = level.withColumn("items", F.array().cast("array<bigint>")).withColumn("hits", F.lit(0))
            cands = candidates(lean).select("dim", "ids", "last_attr")
        cands = staged(cands, "cands")
        if measure == SCORE_MASS:
            good = score_mass_bound(cands, lists, n).where(F.col("bound") >= theta - 1e-9).select("key")
            cands = staged(cands.withColumn("key", F.array_join("ids", "&")).join(good, "key", "left_semi").drop("key"), "cands")
        found = qualities(members, cands, lists, n, measure, kind).where(F.col("quality") >= theta - 1e-12)
        level = staged(cands.withColumn("key", F.array_join("ids", "&")).join(found, "key").drop("key"), "level")
        rows = level.limit(max_level_rows + 1).count()
        if not rows:
            break
        if rows > max_level_rows:
            raise ValueError(f"level {dim + 1} has over {max_level_rows} subspaces; raise theta_q or set max_dim")
        out, dim = out.unionByName(level.select("dim", "ids", "last_attr", "quality")), dim + 1
    return out


def closure_violations(subs: DataFrame) -> DataFrame:
    """Subspaces with a subset one smaller that is not among subs."""
    k = subs.where("dim > 1").select("dim", F.array_join("ids", "&").alias("key"), "ids").withColumn("drop", F.explode(F.sequence(F.lit(0), F.size("ids") - 1)))
    sub = F.array_join(F.filter("ids", lambda x, i: i != F.col("drop")), "&")
    return k.select("key", sub.alias("sub")).join(subs.select(F.array_join("ids", "&").alias("sub")), "sub", "left_anti")


def included_in(small: Column, big: Column) -> Column:
    """Whether the first subspace's intervals are all among the other's, and fewer."""
    return (F.size(F.array_except(small, big)) == 0) & (F.size(small) < F.size(big))
