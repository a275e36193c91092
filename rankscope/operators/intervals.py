"""Stage 2: joining neighbouring intervals whose joint best-N list neither of them dominates.

The list of a joined interval lies within the lists of its parts, ties included: an item's rank
in its part is no worse than its rank in the whole. So every list comes from the bucket lists
and D is not read again. An item of the joint list that lies in a part is also in the part's
list, so a part's share of it is a count of positions.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rankscope.functions.quality import check_threshold, need
from rankscope.operators.buckets import Domain
from rankscope.operators.top import COMPETITION, top_n
from rankscope.plans.staging import staged

SOME_SPLIT, ALL_SPLITS = "some_split", "all_splits"
BY_WIDTH, PASSES = "by_width", "passes"


def interval_id(attr: str = "attr", lo: str = "lo", hi: str = "hi"):
    return F.concat(F.col(attr), F.lit("#"), F.col(lo).cast("string"), F.lit("-"), F.col(hi).cast("string"))


def span_table(lists: DataFrame, domains: list[Domain]) -> DataFrame:
    """All position ranges of ordered attributes, and the single positions of unordered ones: metadata."""
    rows = [(d.attr, lo, hi, hi - lo + 1, d.buckets[lo].low, d.buckets[hi].high, sum(b.n for b in d.buckets[lo : hi + 1])) for d in domains for lo in range(len(d.buckets)) for hi in range(lo, len(d.buckets) if d.ordered else lo + 1)]
    return lists.sparkSession.createDataFrame(rows, "attr string, lo int, hi int, width int, low string, high string, n long")


def span_lists(lists: DataFrame, domains: list[Domain], n: int, ties: str = COMPETITION, by: list[str] | None = None) -> DataFrame:
    """(attr, lo, hi, item_id, score, pos, rk): the best-N list of every span, from the bucket lists."""
    spans = span_table(lists, domains).select(F.col("attr").alias("a"), "lo", "hi")
    wide = lists.drop("rk").join(F.broadcast(spans), (F.col("attr") == F.col("a")) & F.col("pos").between(F.col("lo"), F.col("hi"))).drop("a")
    return top_n(wide, [*(by or []), "attr", "lo", "hi"], n, ties)


def splits(span_top: DataFrame, theta: float, n: int, short_lists: str = "literal", by: list[str] | None = None) -> DataFrame:
    """(attr, lo, hi, cut, left, right, mixed): how many items of a span's list lie on each side of a cut, and whether neither side has theta of it."""
    check_threshold(theta, "theta_dom")
    keys = [*(by or []), "attr", "lo", "hi"]
    counts = span_top.where("lo < hi").groupBy(*keys, "pos").agg(F.count("*").cast("int").alias("m"))
    per = counts.groupBy(*keys).agg(F.collect_list(F.struct("pos", "m")).alias("at"), F.sum("m").cast("int").alias("items"))  # an entry a bucket
    cut = per.select(*keys, "at", "items", F.explode(F.sequence("lo", F.col("hi") - 1)).alias("cut"))
    left = F.aggregate("at", F.lit(0), lambda s, x: s + F.when(x["pos"] <= F.col("cut"), x["m"]).otherwise(0))
    whole = F.lit(need(theta, n)) if short_lists == "literal" else F.ceil(theta * F.least(F.lit(n), F.col("items")) - 1e-9)
    out = cut.select(*keys, "cut", left.alias("left"), (F.col("items") - left).alias("right"), whole.alias("need"))
    return out.withColumn("mixed", (F.col("left") < F.col("need")) & (F.col("right") < F.col("need")))


def dominance_pairs(split: DataFrame, n: int) -> DataFrame:
    """Ratios of both sides of each cut, and the verdict: left, right, both (only with ties) or none."""
    lead, follow = F.col("left") >= F.col("need"), F.col("right") >= F.col("need")
    verdict = F.when(lead & follow, "both").when(lead, "left").when(follow, "right").otherwise("none")
    return split.select("attr", "lo", "hi", "cut", F.round(F.col("left") / n, 6).alias("left_share"), F.round(F.col("right") / n, 6).alias("right_share"), verdict.alias("verdict"))


def expand_intervals(spans: DataFrame, split: DataFrame, strategy: str = BY_WIDTH, mode: str = SOME_SPLIT, guard: str = "mixed", max_passes: int | None = None) -> DataFrame:
    """(attr, lo, hi): the intervals present when no neighbours can be joined any more.

    by_width settles the spans of an attribute from narrow to wide in one aggregate, as a span
    depends on narrower ones alone. passes joins neighbours round by round. all_splits asks every
    cut with both sides present to be mixed. guard='dominated' joins where one side dominates
    instead, which turns the trend with the threshold round; it is kept for comparison.
    """
    if guard == "dominated":
        split = split.withColumn("mixed", ~F.col("mixed"))
    single = spans.where("lo = hi").select("attr", "lo", "hi")
    if strategy == PASSES:
        have, rounds = single, 0
        while max_passes is None or rounds < max_passes:
            l, r = have.select("attr", "lo", F.col("hi").alias("cut")), have.select("attr", (F.col("lo") - 1).alias("cut"), "hi")  # noqa: E741
            new = split.where("mixed").join(l.join(r, ["attr", "cut"]), ["attr", "lo", "hi", "cut"]).select("attr", "lo", "hi").distinct()
            new = staged(new.join(have, ["attr", "lo", "hi"], "left_anti"), "spans")
            if new.isEmpty():
                break
            have, rounds = have.unionByName(new), rounds + 1
        return have
    code = lambda lo, hi: lo * 100_000 + hi
    singles = single.groupBy("attr").agg(F.collect_list(code(F.col("lo").cast("long"), F.col("hi"))).alias("have"))
    cuts = split.groupBy("attr", "lo", "hi").agg(F.collect_list(F.struct("cut", "mixed")).alias("cuts"))
    todo = cuts.groupBy("attr").agg(F.array_sort(F.collect_list(F.struct((F.col("hi") - F.col("lo")).alias("w"), F.col("lo").cast("long").alias("lo"), F.col("hi").cast("long").alias("hi"), "cuts"))).alias("todo"))

    def step(have, s):
        held = lambda lo, hi: F.array_contains(have, code(lo, hi))
        both = lambda c: held(s["lo"], c["cut"].cast("long")) & held(c["cut"].cast("long") + 1, s["hi"])
        some = F.exists(s["cuts"], lambda c: both(c) & c["mixed"])
        every = F.forall(s["cuts"], lambda c: ~both(c) | c["mixed"])
        return F.when(some & every if mode == ALL_SPLITS else some, F.concat(have, F.array(code(s["lo"], s["hi"])))).otherwise(have)

    none = F.array().cast(todo.schema["todo"].dataType)
    done = singles.join(todo, "attr", "left").select("attr", F.explode(F.aggregate(F.coalesce("todo", none), F.col("have"), step)).alias("x"))
    return done.select("attr", F.floor(F.col("x") / 100_000).cast("int").alias("lo"), (F.col("x") % 100_000).cast("int").alias("hi"))


def tight_violations(present: DataFrame, split: DataFrame, mode: str = SOME_SPLIT) -> DataFrame:
    """Joined intervals without a mixed cut into present halves (or, for all_splits, with one that is not)."""
    l, r = present.select("attr", "lo", F.col("hi").alias("cut")), present.select("attr", (F.col("lo") - 1).alias("cut"), "hi")  # noqa: E741
    cuts = split.join(l.join(r, ["attr", "cut"]), ["attr", "lo", "hi", "cut"])
    good = cuts.groupBy("attr", "lo", "hi").agg((F.bool_and("mixed") if mode == ALL_SPLITS else F.bool_or("mixed")).alias("ok")).where("ok").select("attr", "lo", "hi")
    return present.where("lo < hi").join(good, ["attr", "lo", "hi"], "left_anti")


def without_full_domains(present: DataFrame, domains: list[Domain]) -> DataFrame:
    """Leaves out intervals that cover a whole domain: they say nothing of an item, and join with everything."""
    whole = [(d.attr, 0, len(d.buckets) - 1) for d in domains if len(d.buckets) > 1]
    return present.join(F.broadcast(present.sparkSession.createDataFrame(whole, "attr string, lo int, hi int")), ["attr", "lo", "hi"], "left_anti") if whole else present


def interval_lists(span_top: DataFrame, present: DataFrame) -> DataFrame:
    """(id, attr, lo, hi, item_id, score, rk) of the intervals that are present."""
    rows = span_top.join(F.broadcast(present), ["attr", "lo", "hi"])
    return rows.select(interval_id().alias("id"), "attr", "lo", "hi", "item_id", "score", "rk")
