"""DuckDB twins of the views and stages, as chains of common table expressions."""

from __future__ import annotations

from rankscope.functions.quality import need
from rankscope.sources.catalog import ORDERED, PROFILE_KINDS, RATINGS, RESTAURANT_KINDS
from rankscope.sources.targets import CONTINUOUS, FILTERS, Target, place, targets

PROFILE = """profile AS (
    SELECT o_orderkey AS item_id, o_totalprice AS totalprice, CAST(year(o_orderdate) AS INTEGER) AS oyear, CAST(month(o_orderdate) AS INTEGER) AS omonth, o_orderstatus AS status,
           CAST(o_orderpriority[1:1] AS INTEGER) AS prio, c_acctbal AS acctbal, c_mktsegment AS segment, r_name AS region,
           nlines, qty, ext, maxdisc, maxtax, nparts, nret, nopen, maxsize, nret > 0 AS has_return, o_orderstatus = 'O' AS is_open,
           n_name AS nation, avgret, CAST(n_nationkey % 5 AS DOUBLE) AS nx, CAST(n_nationkey // 5 AS DOUBLE) AS ny
    FROM orders JOIN (
        SELECT l_orderkey, count(*) AS nlines, count(DISTINCT l_partkey) AS nparts, sum(l_quantity) AS qty,
               CAST(sum(CAST(l_extendedprice AS DECIMAL(12,2))) AS DOUBLE) AS ext, max(l_discount) AS maxdisc, max(l_tax) AS maxtax,
               count(*) FILTER (l_returnflag = 'R') AS nret, count(*) FILTER (l_linestatus = 'O') AS nopen, max(p_size) AS maxsize,
               round(CAST(sum(CAST(p_retailprice AS DECIMAL(12,4))) AS DOUBLE) / count(*), 4) AS avgret
        FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY l_orderkey
    ) ON o_orderkey = l_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey
)"""

MEANS = ", ".join(f"round(avg(CASE WHEN {side} = {i} THEN stars END), 0) AS rtg_{s}{i}" for s, side in (("a", "age"), ("o", "job")) for i in range(8))
RESTAURANTS = f"""rests AS (
    SELECT p_partkey AS item_id, CAST(least(4, floor((p_retailprice - lo) * 5 / (hi - lo))) + 1 AS INTEGER) AS price, {", ".join(RATINGS)}
    FROM part CROSS JOIN (SELECT min(p_retailprice) AS lo, max(p_retailprice) AS hi FROM part)
    LEFT JOIN (
        SELECT l_partkey, {MEANS} FROM (
            SELECT l_partkey, ceil(l_quantity / 10) AS stars, greatest(0, least(7, floor((c_acctbal + 1000) * 8 / 11000))) AS age, c_nationkey % 8 AS job
            FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey
        ) GROUP BY l_partkey
    ) ON p_partkey = l_partkey
)"""

SEARCHES = """log AS (
    SELECT user_id || '@' || CAST(CAST(ts AS DATE) AS VARCHAR) AS search_id, user_id, CAST(user_id % 4 AS INTEGER) AS treatment,
           list_sort(coalesce(list(DISTINCT k) FILTER (event_type = 'purchase'), [])) AS faved_positions,
           list_sort(coalesce(list(DISTINCT k // 10) FILTER (event_type = 'signup'), [])) AS faved_groups, count(*) AS n_events
    FROM (SELECT *, CAST(json_extract(props, '$.k') AS INTEGER) AS k FROM events) GROUP BY user_id, CAST(ts AS DATE)
), marked AS (
    SELECT *, len(faved_positions) + len(faved_groups) > 0 AS productive,
           len(list_distinct(list_concat(faved_positions, flatten(list_transform(faved_groups, lambda g: range(g * 10, g * 10 + 10)))))) AS n_faves
    FROM log
)"""


def components(view: str, desirable: list[tuple[str, str, float]]) -> str:
    """Sum of the components of attribute-rank over a view."""
    parts = []
    for name, way, w in desirable:
        best = "min" if way == "asc" else "max"
        parts.append(f"{w} * CASE WHEN {name} IS NULL THEN 0.0 WHEN max({name}) OVER () = min({name}) OVER () THEN 1.0 ELSE 1 - abs({name} - {best}({name}) OVER ()) / CAST(max({name}) OVER () - min({name}) OVER () AS DOUBLE) END")
    return " + ".join(parts)


def grid(view: str, source: str, kinds: dict[str, str], score: str, theta_dom: float = 0.51, n: int = 100, where: str = "true", guard: str = "mixed", passes: int | None = None, every: bool = False) -> str:
    """CTEs up to `tops` and `iv` over a view; source is the CTE that defines it."""
    long = " UNION ALL ".join(
        f"SELECT item_id, score, '{a}' AS attr, {'CAST(' + a + ' AS DOUBLE)' if k == ORDERED else 'CAST(NULL AS DOUBLE)'} AS v, {'CAST(NULL AS VARCHAR)' if k == ORDERED else a} AS t, {int(k == ORDERED)} AS ord FROM d WHERE {a} IS NOT NULL"
        for a, k in kinds.items()
    )
    lim = need(theta_dom, n)
    test = f"lft < {lim} AND rgt < {lim}" if guard == "mixed" else f"NOT (lft < {lim} AND rgt < {lim})"
    out = f"""{source},
d AS (SELECT * FROM (SELECT *, CAST({score} AS DOUBLE) AS score FROM {view} WHERE {where}) WHERE score IS NOT NULL),
long AS ({long}),
st AS (SELECT attr, min(v) AS mn, max(v) AS mx, count(DISTINCT v) AS nd FROM long GROUP BY attr),
raw AS (SELECT l.*, CASE WHEN ord = 0 THEN NULL WHEN nd > 5 THEN least(4.0, floor((v - mn) * 5 / (mx - mn))) ELSE v END AS b FROM long l JOIN st USING (attr)),
coded0 AS (SELECT *, CAST(dense_rank() OVER (PARTITION BY attr ORDER BY b, t) - 1 AS INTEGER) AS pos FROM raw),
coded AS (SELECT * FROM coded0 WHERE attr IN (SELECT attr FROM coded0 GROUP BY attr HAVING max(pos) > 0)),
bt AS (SELECT * FROM (SELECT attr, pos, ord, item_id, score, rank() OVER (PARTITION BY attr, pos ORDER BY score DESC) AS rk FROM coded) WHERE rk <= {n}),
ps AS (SELECT attr, pos, any_value(ord) AS ord, count(*) AS n, min(v) AS lov, max(v) AS hiv, min(t) AS t FROM coded GROUP BY attr, pos),
spans AS (SELECT a.attr, a.pos AS lo, b.pos AS hi FROM ps a JOIN ps b ON a.attr = b.attr AND a.pos <= b.pos AND (a.ord = 1 OR a.pos = b.pos)),
sp AS (SELECT * FROM (SELECT s.attr, s.lo, s.hi, b.item_id, b.score, b.pos, rank() OVER (PARTITION BY s.attr, s.lo, s.hi ORDER BY b.score DESC) AS rk FROM bt b JOIN spans s ON b.attr = s.attr AND b.pos BETWEEN s.lo AND s.hi) WHERE rk <= {n}),
splits AS (SELECT attr, lo, hi, cut, count(*) FILTER (pos <= cut) AS lft, count(*) FILTER (pos > cut) AS rgt FROM (SELECT attr, lo, hi, pos, unnest(range(lo, hi)) AS cut FROM sp WHERE lo < hi) GROUP BY ALL),
mixed AS (SELECT attr, lo, hi, CAST(cut AS INTEGER) AS cut FROM splits WHERE {test}),
a1 AS (SELECT attr, lo, hi FROM spans WHERE lo = hi)"""
    rounds = range(2, 6) if passes is None else range(2, passes + 2)
    for w in rounds:
        width = f"m.hi - m.lo = {w - 1}" if passes is None else "true"
        if every:  # all cuts with both sides present must be mixed
            out += f""",
a{w} AS (SELECT * FROM a{w - 1} UNION SELECT m.attr, m.lo, m.hi FROM splits m JOIN a{w - 1} l ON l.attr = m.attr AND l.lo = m.lo AND l.hi = m.cut JOIN a{w - 1} r ON r.attr = m.attr AND r.lo = m.cut + 1 AND r.hi = m.hi WHERE m.hi - m.lo = {w - 1} GROUP BY m.attr, m.lo, m.hi HAVING bool_and({test}))"""
            continue
        out += f""",
a{w} AS (SELECT * FROM a{w - 1} UNION SELECT m.attr, m.lo, m.hi FROM mixed m JOIN a{w - 1} l ON l.attr = m.attr AND l.lo = m.lo AND l.hi = m.cut JOIN a{w - 1} r ON r.attr = m.attr AND r.lo = m.cut + 1 AND r.hi = m.hi WHERE {width})"""
    return (
        out
        + f""",
present AS (SELECT * FROM a{rounds[-1]}),
tops AS (SELECT attr || '#' || lo || '-' || hi AS id, attr, lo, hi, item_id, score, rk FROM sp JOIN present USING (attr, lo, hi)),
iv AS (SELECT id, attr, list(DISTINCT item_id) AS items FROM tops GROUP BY id, attr)"""
    )


def subspaces(theta_q: float, n: int = 100, max_dim: int = 99) -> str:
    """`sub` over `iv`; the WITH before it must be RECURSIVE."""
    return f"""sub AS (
    SELECT 1 AS dim, [id] AS ids, attr AS last_attr, items FROM iv
    UNION ALL
    SELECT s.dim + 1, list_append(s.ids, i.id), i.attr, list_intersect(s.items, i.items) FROM sub s JOIN iv i ON i.attr > s.last_attr
    WHERE s.dim < {max_dim} AND len(list_intersect(s.items, i.items)) >= {need(theta_q, n)}
), keyed AS (SELECT dim, array_to_string(ids, '&') AS key, ids, items, len(items) AS hits FROM sub)"""


MAXIMAL = """maxi AS (
    SELECT * FROM keyed k WHERE NOT EXISTS (SELECT 1 FROM keyed b WHERE b.dim = k.dim + 1 AND list_has_all(b.ids, k.ids))
)"""

TOTALS = """sc AS (SELECT DISTINCT item_id, score FROM tops),
texts AS (
    SELECT attr || '#' || lo || '-' || hi AS id,
           CASE WHEN l = h THEN attr || ' = ' || l ELSE attr || ' in [' || l || ', ' || h || ']' END AS text
    FROM (
        SELECT s.attr, s.lo, s.hi,
               CASE WHEN a.ord = 0 THEN a.t WHEN a.lov = floor(a.lov) THEN CAST(CAST(a.lov AS BIGINT) AS VARCHAR) ELSE CAST(a.lov AS VARCHAR) END AS l,
               CASE WHEN b.ord = 0 THEN b.t WHEN b.hiv = floor(b.hiv) THEN CAST(CAST(b.hiv AS BIGINT) AS VARCHAR) ELSE CAST(b.hiv AS VARCHAR) END AS h
        FROM spans s JOIN ps a ON a.attr = s.attr AND a.pos = s.lo JOIN ps b ON b.attr = s.attr AND b.pos = s.hi
    )
), cl AS (
    SELECT m.key AS cluster_id, m.dim, m.hits, m.items, m.ids,
           (SELECT round(sum(score), 4) FROM (SELECT score FROM sc WHERE list_contains(m.items, sc.item_id) ORDER BY score DESC LIMIT 10)) AS top10_score,
           (SELECT string_agg(x.text, ' and ' ORDER BY list_position(m.ids, x.id)) FROM texts x WHERE list_contains(m.ids, x.id)) AS label
    FROM maxi m
)"""


def profile_grid(score: str = "ext", theta_dom: float = 0.51, kinds: dict[str, str] | None = None, **more) -> str:
    return grid("profile", PROFILE, kinds or PROFILE_KINDS, score, theta_dom, **more)


def restaurant_grid(score: str, theta_dom: float = 0.7, **more) -> str:
    return grid("rests", RESTAURANTS, RESTAURANT_KINDS, score, theta_dom, **more)


def dense(theta: float, max_dim: int, attrs: dict[str, str], view: str, extra: str = "") -> str:
    """Dense units: `m` (item, unit), then u1.. by self-joins of the members."""
    long = " UNION ALL ".join(f"SELECT item_id, '{a}' AS attr, CAST({a} AS DOUBLE) AS v FROM {view} WHERE {a} IS NOT NULL" for a in attrs)
    out = f"""dl AS ({long}{extra}),
ds AS (SELECT attr, min(v) AS mn, max(v) AS mx FROM dl GROUP BY attr),
m AS (SELECT item_id, attr, attr || '#' || CAST(CASE WHEN mx = mn THEN 0 ELSE least(4, floor((v - mn) * 5 / (mx - mn))) END AS INTEGER) AS unit FROM dl JOIN ds USING (attr)),
lim AS (SELECT greatest(1, ceil({theta} * count(*) - 1e-9)) AS least_n, count(*) AS total FROM {view}),
u1 AS (SELECT unit AS key, 1 AS dim, count(*) AS support FROM m GROUP BY unit HAVING count(*) >= (SELECT least_n FROM lim)),
h AS (SELECT item_id, attr, unit FROM m WHERE unit IN (SELECT key FROM u1)),
m1 AS (SELECT item_id, attr AS last, unit AS key FROM h)"""
    for k in range(2, max_dim + 1):
        out += f""",
w{k} AS (SELECT a.item_id, h.attr AS last, a.key || '&' || h.unit AS key FROM m{k - 1} a JOIN h ON h.item_id = a.item_id AND a.last < h.attr),
u{k} AS (SELECT key, {k} AS dim, count(*) AS support FROM w{k} GROUP BY key HAVING count(*) >= (SELECT least_n FROM lim)),
m{k} AS (SELECT * FROM w{k} WHERE key IN (SELECT key FROM u{k}))"""
    return out + ",\nunits AS (" + " UNION ALL ".join(f"SELECT * FROM u{k}" for k in range(1, max_dim + 1)) + ")"


QUANTILES = "[" + ", ".join(f"{i / 100}" for i in range(101)) + "]"
VALUES = f"""vals AS MATERIALIZED (SELECT {', '.join(f'quantile_disc({a}, {QUANTILES}) AS q_{a}' if a in CONTINUOUS else f'list_sort(list(DISTINCT {a})) AS q_{a}' for a in FILTERS)} FROM profile)"""


def required(target: Target) -> str:
    """A target's requirements over `profile` and `vals`; which value stands there depends on how many an attribute has."""
    parts = []
    for attr, share, side in target.required:
        cases = []
        for n in (range(101, 102) if attr in CONTINUOUS else range(0, 64)):
            kind, at = place(attr, share, side, n)
            cases.append((n, f"{attr} IS NOT NULL" if kind == "any" else f"{attr} {kind} q_{attr}[{at + 1}]"))
        if len(cases) == 1:
            parts.append(cases[0][1])
        else:
            by: dict[str, list[int]] = {}
            for n, text in cases:
                by.setdefault(text, []).append(n)
            parts.append("CASE " + " ".join(f"WHEN len(q_{attr}) IN ({', '.join(map(str, ns))}) THEN {text}" for text, ns in by.items()) + " END")
    return " AND ".join(parts)


def matches() -> str:
    """`hit`: the items of every target with their scores."""
    one = [f"SELECT {t.target_id} AS target_id, *, {components('m', t.desirable)} AS score FROM (SELECT p.* FROM profile p, vals WHERE {required(t)}) m" for t in targets()]
    return f"{PROFILE.replace('profile AS (', 'profile AS MATERIALIZED (', 1)},\n{VALUES},\nhit AS (" + "\nUNION ALL ".join(one) + ")"


def target_lists(n: int = 100) -> str:
    """`bt` of every target: positions are those of buckets that hold items, of attributes with more than one."""
    long = " UNION ALL ".join(
        f"SELECT target_id, item_id, score, '{a}' AS attr, {'CAST(' + a + ' AS DOUBLE)' if k == ORDERED else 'CAST(NULL AS DOUBLE)'} AS v, {'CAST(NULL AS VARCHAR)' if k == ORDERED else a} AS t, {int(k == ORDERED)} AS ord FROM hit WHERE {a} IS NOT NULL"
        for a, k in PROFILE_KINDS.items()
    )
    return f"""{matches()},
long AS ({long}),
st AS (SELECT target_id, attr, min(v) AS mn, max(v) AS mx, count(DISTINCT v) AS nd FROM long GROUP BY ALL),
raw AS (SELECT l.*, CASE WHEN ord = 0 THEN NULL WHEN nd > 5 THEN least(4.0, floor((v - mn) * 5 / (mx - mn))) ELSE v END AS b FROM long l JOIN st USING (target_id, attr)),
coded AS (SELECT *, CAST(dense_rank() OVER (PARTITION BY target_id, attr ORDER BY b, t) - 1 AS INTEGER) AS pos FROM raw),
bt AS (SELECT * FROM (SELECT *, rank() OVER (PARTITION BY target_id, attr, pos ORDER BY score DESC) AS rk, max(pos) OVER (PARTITION BY target_id, attr) AS top FROM coded) WHERE rk <= {n} AND top > 0)"""
