"""Stage 1: domains, buckets, and the best-N list of each bucket.

Only this stage reads all of D. A domain is metadata: at most max_bins or max_values rows an
attribute, whatever the size of D. The lists are built in one pass over D: positions become
expressions in generated code, a row is unfolded into its attributes, and ranks are cut within
each partition before the one shuffle of at most partitions x attributes x buckets x N rows.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from rankscope.functions.quantiles import exact_quantiles
from rankscope.operators.top import COMPETITION, top_n
from rankscope.plans.staging import discard, staged
from rankscope.sources.catalog import ORDERED, UNORDERED

VALUE, WIDTH, DEPTH, CUTS = "value", "width", "depth", "cuts"
#: Values of an unordered attribute; one that has more is no clustering attribute.
MAX_VALUES = 1000


@dataclass
class Bucket:
    pos: int
    low: str
    high: str
    n: int
    code: object  # value, or number of the bin


@dataclass
class Domain:
    attr: str
    kind: str
    mode: str
    buckets: list[Bucket] = field(default_factory=list)
    bounds: tuple = ()

    @property
    def ordered(self) -> bool:
        return self.kind == ORDERED

    def code(self) -> Column:
        """Value or bin number of a row."""
        v = F.col(self.attr)
        if self.mode == VALUE:
            return v.cast("double") if self.ordered else v.cast("string")
        v = v.cast("double")
        if self.mode == WIDTH:
            lo, hi, bins = self.bounds
            return F.when(v.isNotNull(), F.least(F.lit(float(bins - 1)), F.floor((v - lo) * bins / (hi - lo)).cast("double")))  # least() passes over nulls
        cuts = self.bounds
        out = F.when(v.isNull(), None)
        for i, c in enumerate(cuts):
            out = out.when(v < c, float(i))
        return out.otherwise(float(len(cuts)))

    def position(self) -> Column:
        """Place of the row's bucket in the domain; null for a missing value."""
        if not self.buckets:
            return F.lit(None).cast("int")
        table = F.create_map(*[x for b in self.buckets for x in (F.lit(b.code), F.lit(b.pos))])
        code = self.code()
        return F.when(code.isNotNull(), F.try_element_at(table, code))


def attr_domains(df: DataFrame, kinds: dict[str, str], max_bins: int = 5, mode: str = "auto", cuts: dict[str, list[float]] | None = None, drop_single: bool = True) -> list[Domain]:
    """Domain of each attribute as it occurs in D, in the order of kinds.

    auto takes one bucket a value for unordered attributes and ordered ones of at most max_bins
    values, else max_bins bins of equal width, the empty ones left out. Attributes with a single
    bucket are dropped, as they can tell nothing apart. Two aggregates over D.
    """
    ordered = [a for a, k in kinds.items() if k == ORDERED]
    probes = [f(F.col(a).cast("double")).alias(f"{p}_{a}") for a in ordered for p, f in [("lo", F.min), ("hi", F.max)] + [("nd", F.approx_count_distinct)] * (mode == "auto")]
    stats = df.agg(F.count("*").alias("n"), *probes).first()  # one row
    few = [a for a in ordered if mode == VALUE or (mode == "auto" and stats[f"nd_{a}"] <= 8 * max_bins)]
    found: dict[str, list] = {}
    if few:
        long = df.select(*[F.col(a).cast("double").alias(a) for a in few]).unpivot([], few, "attr", "v").where("v is not null")
        for r in few_values(long, few):
            found.setdefault(r.attr, []).append((r.v, r["count"]))
    out: dict[str, Domain] = {}
    depths = exact_quantiles(df, [a for a in ordered if stats[f"lo_{a}"] is not None], max_bins, inner=True) if mode == DEPTH else {}
    for a in ordered:
        if mode == VALUE or (a in few and len(found.get(a, [])) <= max_bins):
            out[a] = Domain(a, ORDERED, VALUE, [Bucket(i, fmt(v), fmt(v), n, v) for i, (v, n) in enumerate(sorted(found.get(a, [])))])
        elif stats[f"lo_{a}"] is not None:
            lo, hi = stats[f"lo_{a}"], stats[f"hi_{a}"]
            if mode == DEPTH:
                out[a] = Domain(a, ORDERED, DEPTH, bounds=tuple(sorted(set(depths[a]))))
            elif cuts and a in cuts:
                out[a] = Domain(a, ORDERED, CUTS, bounds=tuple(cuts[a]))
            else:
                out[a] = Domain(a, ORDERED, WIDTH, bounds=(lo, hi, max_bins if hi > lo else 1))
                if hi == lo:
                    out[a] = Domain(a, ORDERED, VALUE, [Bucket(0, fmt(lo), fmt(lo), stats["n"], lo)])
    binned = [d for d in out.values() if not d.buckets and d.bounds]
    if binned:
        parts = F.explode(F.array(*[F.struct(F.lit(d.attr).alias("attr"), d.code().alias("code"), F.col(d.attr).cast("double").alias("v")) for d in binned]))
        rows = df.select(parts.alias("x")).select("x.*").where("code is not null").groupBy("attr", "code").agg(F.min("v").alias("lo"), F.max("v").alias("hi"), F.count("*").alias("n")).collect()  # bins
        for d in binned:
            own = sorted((r for r in rows if r.attr == d.attr), key=lambda r: r.code)
            d.buckets = [Bucket(i, fmt(r.lo), fmt(r.hi), r.n, r.code) for i, r in enumerate(own)]
    unordered = [a for a, k in kinds.items() if k == UNORDERED]
    if unordered:
        long = df.select(*[F.col(a).cast("string").alias(a) for a in unordered]).unpivot([], unordered, "attr", "v").where("v is not null")
        rows = few_values(long, unordered)
        for a in unordered:
            own = sorted((r.v, r["count"]) for r in rows if r.attr == a)
            out[a] = Domain(a, UNORDERED, VALUE, [Bucket(i, v, v, n, v) for i, (v, n) in enumerate(own)])
    return [out[a] for a in kinds if a in out and (len(out[a].buckets) > 1 or not drop_single)]


def few_values(long: DataFrame, attrs: list[str]) -> list:
    """(attr, v, count) of attributes with at most MAX_VALUES values each; more is an error before anything comes to the driver."""
    counts = staged(long.groupBy("attr", "v").count(), "values")
    wide = counts.groupBy("attr").agg(F.count("*").alias("n")).where(F.col("n") > MAX_VALUES).limit(1).collect()
    if wide:
        raise ValueError(f"{wide[0].attr} has {wide[0].n} values, over {MAX_VALUES}; leave it out, group its values or give it bins")
    out = counts.collect()  # at most MAX_VALUES an attribute
    discard(counts)
    return out


def fmt(v: float) -> str:
    return str(int(v)) if float(v).is_integer() and abs(v) < 1e15 else repr(float(v))


def domain_table(df: DataFrame, domains: list[Domain]) -> DataFrame:
    """Domains as a table: attr, kind, pos, low, high, n."""
    rows = [(d.attr, d.kind, b.pos, b.low, b.high, b.n) for d in domains for b in d.buckets]
    return df.sparkSession.createDataFrame(rows, "attr string, kind string, pos int, low string, high string, n long")


def positions(df: DataFrame, domains: list[Domain], by: list[str] | None = None) -> DataFrame:
    """item_id, score and one row an attribute with the position of the row's bucket; by passes more keys through."""
    parts = F.array(*[F.struct(F.lit(d.attr).alias("attr"), d.position().alias("pos")) for d in domains]) if domains else F.array().cast("array<struct<attr:string,pos:int>>")
    keys = by or []
    return df.select(*keys, "item_id", "score", F.explode(parts).alias("x")).select(*keys, "item_id", "score", "x.attr", "x.pos").where("pos is not null")


def score_floors(df: DataFrame, domains: list[Domain], n: int, fraction: float = 0.1) -> DataFrame:
    """(attr, pos, floor): the n-th best score of a sample of each bucket, which no better item of D can lie below; none for buckets with fewer sampled items."""
    kept = F.pmod(F.xxhash64("item_id"), F.lit(1_000_003)) < int(fraction * 1_000_003)
    top = top_n(positions(df.where(kept), domains), ["attr", "pos"], n)
    return top.groupBy("attr", "pos").agg(F.count("*").alias("m"), F.min("score").alias("floor")).where(F.col("m") >= n).select("attr", "pos", "floor")


def bucket_top_lists(df: DataFrame, domains: list[Domain], n: int, ties: str = COMPETITION, by: list[str] | None = None, floors: DataFrame | None = None, salts: int = 0, max_list_rows: int | None = None) -> DataFrame:
    """(attr, pos, item_id, score, rk): the best-N list of each bucket; by adds keys such as a target.

    floors, at most one row a bucket, are broadcast and cut rows before they are unfolded and
    sorted; lists do not change. max_list_rows stops a storm of ties with an error.
    """
    keys = by or []
    rows = positions(df, domains, keys)
    if floors is not None:
        rows = rows.join(F.broadcast(floors), ["attr", "pos"], "left").where("floor is null or score >= floor").drop("floor")
    lists = top_n(rows, [*keys, "attr", "pos"], n, ties, salts)
    if max_list_rows:
        check_lists(lists, max_list_rows, keys)
    return lists.select(*keys, "attr", "pos", "item_id", "score", "rk")


def check_lists(lists: DataFrame, max_list_rows: int, keys: list[str] | None = None) -> None:
    """A list that ties make longer than max_list_rows is an error: it would be one array, or one task's work, later on."""
    sizes = lists.groupBy(*(keys or []), "attr", "pos").count().where(F.col("count") > max_list_rows).limit(1).collect()
    if sizes:
        raise ValueError(f"a list of {sizes[0]['attr']} holds {sizes[0]['count']} items; use ties='strict', or a score that tells items apart")
