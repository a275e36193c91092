"""A hundred target profiles over the order profile, by arithmetic of their number alone."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from rankscope.functions.quantiles import exact_quantiles
from rankscope.sources.catalog import PROFILE_KINDS

FILTERS = [*PROFILE_KINDS, "has_return", "is_open"]
RANKED = ["totalprice", "acctbal", "qty", "ext", "nlines", "prio"]
SHARES = (1.0, 0.6, 0.3, 0.1, 0.03)
CONTINUOUS = {"totalprice", "acctbal", "qty", "ext"}
#: Counts whose first value holds about half of the items: the last one is left out.
LOPSIDED = {"nret", "nopen"}


@dataclass
class Target:
    target_id: int
    required: list[tuple[str, float, int]]  # attribute, share to keep, side
    desirable: list[tuple[str, str, float]]
    seeker_nation: int


def targets(n: int = 100) -> list[Target]:
    """Target t asks for 3 + t mod 13 attributes and ranks by 1 + t mod 6."""
    out = []
    for t in range(n):
        required = [(FILTERS[(5 * t + 3 * j) % 19], SHARES[t % 5] if j == 0 else 0.92, (t + j) % 3) for j in range(3 + t % 13)]
        wanted: list[tuple[str, str, float]] = []
        for j in range(1 + t % 6):
            i = (3 * t + j) % 6
            while any(RANKED[i] == w[0] for w in wanted):
                i = (i + 1) % 6
            wanted.append((RANKED[i], "desc" if (t + j) % 2 == 0 else "asc", 1.0))
        out.append(Target(t, required, sorted(wanted, key=lambda w: RANKED.index(w[0])), t % 25))
    return out


def apply_target(df: DataFrame, target: Target, stats: dict[str, list]) -> DataFrame:
    """D of a target: its requirements as one conjunction that the optimiser can push down."""
    return df.where(condition(target, stats))


def condition(target: Target, values: dict[str, list]) -> Column:
    """A target's requirements as one predicate."""
    return F.expr(predicate(target, values))


def predicate(target: Target, values: dict[str, list]) -> str:
    return " and ".join(requirement(attr, share, side, values[attr]) for attr, share, side in target.required) or "true"


def requirement(attr: str, share: float, side: int, values: list) -> str:
    """What a required attribute must be, by its quantiles or sorted values; every one leaves something out where there are values to leave out."""
    kind, at = place(attr, share, side, len(values))
    return f"{attr} is not null" if kind == "any" else f"{attr} {kind} {literal(values[at])}"


def literal(v) -> str:
    return f"{v!r}D" if isinstance(v, float) else str(v).lower() if isinstance(v, bool) else str(v) if isinstance(v, int) else "'" + str(v).replace("\\", "\\\\").replace("'", "\\'") + "'"


def place(attr: str, share: float, side: int, n: int) -> tuple[str, int]:
    """Comparison and index among n quantiles or sorted values. Continuous: a range of the share, of 0.98 where all is asked
    for. Discrete: a single value for small shares, half of two values, else all but the last or one of five and more."""
    if attr in CONTINUOUS:
        share = min(share, 0.98)
        return (">=", min(n - 1, int((1 - share) * n))) if side else ("<=", min(n - 1, int(share * n)))
    if n < 2:
        return "any", 0
    if share <= 0.3 or n == 2:
        return "=", side % n
    return "<>", side % n if n >= 5 and attr not in LOPSIDED else n - 1


def attribute_values(df: DataFrame) -> dict[str, list]:
    """By filter attribute: 101 quantiles of continuous ones, the values of the others (few)."""
    cont = sorted(CONTINUOUS)
    out = exact_quantiles(df, cont, 100)
    rest = [a for a in FILTERS if a not in CONTINUOUS]
    found = df.agg(*[F.sort_array(F.collect_set(a)).alias(a) for a in rest]).first()
    return out | {a: list(found[a]) for a in rest}


def target_table(df: DataFrame, chosen: list[Target] | None = None) -> DataFrame:
    """The profiles as rows."""
    rows = [(t.target_id, t.seeker_nation, len(t.required), len(t.desirable), [r[0] for r in t.required], [d[0] for d in t.desirable]) for t in (targets() if chosen is None else chosen)]
    return df.sparkSession.createDataFrame(rows, "target_id int, seeker_nation int, n_required int, n_desirable int, required array<string>, desirable array<string>")


def seekers(customers: DataFrame) -> DataFrame:
    """The profile of each customer, one of the hundred by the customer's number, with the customer's own nation."""
    known = target_table(customers).drop("seeker_nation")
    own = customers.select(F.col("c_custkey").alias("seeker_id"), F.pmod("c_custkey", F.lit(100)).cast("int").alias("target_id"), F.col("c_nationkey").alias("seeker_nation"))
    return own.join(F.broadcast(known), "target_id").select("seeker_id", "target_id", "seeker_nation", "n_required", "n_desirable", "required", "desirable")


def target_sizes(df: DataFrame) -> DataFrame:
    """(target_id, matches) of all targets in one pass over the profile."""
    stats = attribute_values(df)
    conds = [F.when(condition(t, stats), F.lit(t.target_id)) for t in targets()]
    matched = df.select(F.explode(F.array_compact(F.array(*conds))).alias("target_id"))
    every = target_table(df).select("target_id")
    return every.join(matched.groupBy("target_id").agg(F.count("*").alias("matches")), "target_id", "left").select("target_id", F.coalesce("matches", F.lit(0)).alias("matches"))


