"""Queries for the general operators, sources, sinks, functions and streams around the method."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from rankscope import pipeline
from rankscope.functions import udfs
from rankscope.operators import top
from rankscope.plans import registry
from rankscope.sources import catalog, formats
from rankscope.streaming import events as streams
from rankscope.streaming import grid as stream_grid

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


class Tables:
    """Tables of one folder by name."""

    def __init__(self, spark: SparkSession, sf_dir: str):
        self.spark, self.sf_dir = spark, sf_dir

    def __getattr__(self, name: str) -> DataFrame:
        return catalog.table(self.spark, self.sf_dir, name)


def op(name: str, make: Callable[[Tables], DataFrame], oracle: str | None = None) -> None:
    QUERIES[name] = lambda s, d: make(Tables(s, d))
    if oracle:
        ORACLES[name] = oracle


def at(c) -> F.Column:
    return F.date_format(c, "yyyy-MM-dd HH:mm:ss")


AT = "strftime({}, '%Y-%m-%d %H:%M:%S')"
col = F.col

op("op_scan_pruned", lambda t: t.lineitem.where("l_quantity > 45").select("l_orderkey", "l_quantity"), "SELECT l_orderkey, l_quantity FROM lineitem WHERE l_quantity > 45")
for form in ("csv", "json", "orc", "parquet"):
    op(f"op_scan_{form}", lambda t, form=form: formats.round_trip(t.customer.select("c_custkey", "c_name", "c_acctbal"), form), "SELECT c_custkey, c_name, c_acctbal FROM customer")
op("op_scan_text", lambda t: formats.round_trip(t.customer.select(col("c_name").alias("value")), "text"), "SELECT c_name AS value FROM customer")
op("op_partitioned", lambda t: formats.partitioned(t.customer.select("c_custkey", "c_mktsegment"), "c_mktsegment", "BUILDING").select("c_custkey"), "SELECT c_custkey FROM customer WHERE c_mktsegment = 'BUILDING'")
op("op_project", lambda t: t.orders.select("o_orderkey", F.struct(F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m")).alias("d")).select("o_orderkey", "d.y", "d.m"), "SELECT o_orderkey, CAST(year(o_orderdate) AS INTEGER) AS y, CAST(month(o_orderdate) AS INTEGER) AS m FROM orders")
op("op_filter", lambda t: t.part.where("p_brand in ('Brand#11', 'Brand#12') or (p_size between 5 and 9 and p_name like '%a%' and p_type is not null)").select("p_partkey"), "SELECT p_partkey FROM part WHERE p_brand IN ('Brand#11', 'Brand#12') OR (p_size BETWEEN 5 AND 9 AND p_name LIKE '%a%' AND p_type IS NOT NULL)")
op("op_join_broadcast", lambda t: t.customer.join(F.broadcast(t.nation), col("c_nationkey") == col("n_nationkey")).groupBy("n_name").agg(F.count("*").alias("n")), "SELECT n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name")
for hint in ("shuffle_hash", "merge"):
    op(f"op_join_{hint}", lambda t, hint=hint: t.lineitem.join(t.orders.hint(hint), col("l_orderkey") == col("o_orderkey")).groupBy("o_orderstatus").agg(F.count("*").alias("n")), "SELECT o_orderstatus, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY o_orderstatus")
op("op_join_extremes", lambda t: t.customer.join(F.broadcast(t.customer.agg(F.max("c_acctbal").alias("hi")))).where("c_acctbal >= hi - 100").select("c_custkey"), "SELECT c_custkey FROM customer WHERE c_acctbal >= (SELECT max(c_acctbal) FROM customer) - 100")
op("op_join_range", lambda t: t.customer.join(F.broadcast(t.spark.range(6).select((col("id") * 2000 - 1000).alias("lo"), (col("id") * 2000 + 999.99).alias("hi"))), col("c_acctbal").between(col("lo"), col("hi"))).groupBy("lo").agg(F.count("*").alias("n")), "SELECT i * 2000 - 1000 AS lo, count(*) AS n FROM customer JOIN range(6) r(i) ON c_acctbal BETWEEN i * 2000 - 1000 AND i * 2000 + 999.99 GROUP BY i")
op("op_join_range_binned", lambda t: t.customer.withColumn("bin", F.floor((col("c_acctbal") + 1000) / 2000)).join(t.spark.range(6).select((col("id") * 2000 - 1000).alias("lo"), (col("id") * 2000 + 999.99).alias("hi"), col("id").alias("bin")), "bin").where("c_acctbal between lo and hi").groupBy("lo").agg(F.count("*").alias("n")), ORACLES["op_join_range"])
op("op_join_theta", lambda t: t.region.alias("a").join(t.region.alias("b"), col("a.r_name") < col("b.r_name")).select(col("a.r_name").alias("a"), col("b.r_name").alias("b")), "SELECT a.r_name AS a, b.r_name AS b FROM region a JOIN region b ON a.r_name < b.r_name")
op("op_join_semi", lambda t: t.orders.join(t.lineitem.where("l_returnflag = 'R'"), col("o_orderkey") == col("l_orderkey"), "left_semi").select("o_orderkey"), "SELECT o_orderkey FROM orders WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey AND l_returnflag = 'R')")
op("op_join_anti", lambda t: t.orders.join(t.lineitem, col("o_orderkey") == col("l_orderkey"), "left_anti").select("o_orderkey"), "SELECT o_orderkey FROM orders WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey)")
for how, word in (("left", "LEFT"), ("right", "RIGHT"), ("full", "FULL")):
    op(f"op_join_{how}", lambda t, how=how: t.documents.select("doc_id", "lang").join(t.labels.where("doc_id % 2 = 0").withColumnRenamed("doc_id", "lid"), col("doc_id") == col("lid"), how).select("doc_id", "lid", "quality"), f"SELECT d.doc_id, l.doc_id AS lid, quality FROM documents d {word} JOIN (SELECT * FROM labels WHERE doc_id % 2 = 0) l ON d.doc_id = l.doc_id")
LAST_VIEW = "WITH f AS (SELECT event_id, user_id, ts FROM events WHERE event_type = 'purchase'), v AS (SELECT user_id, ts FROM events WHERE event_type = 'view') SELECT f.event_id, "
op(
    "op_join_asof",
    lambda t: t.events.where("event_type in ('purchase', 'view')")
    .withColumn("viewed", F.last(F.when(col("event_type") == "view", col("ts")), True).over(Window.partitionBy("user_id").orderBy("ts", F.desc("event_type")).rowsBetween(Window.unboundedPreceding, 0)))
    .where("event_type = 'purchase'")
    .select("event_id", at("viewed").alias("viewed")),
    LAST_VIEW + AT.format("(SELECT max(ts) FROM v WHERE v.user_id = f.user_id AND v.ts <= f.ts)") + " AS viewed FROM f",
)
op("op_join_interval", lambda t: streams.faves_after_views(t.events).select("event_id", at("viewed").alias("viewed")), LAST_VIEW + AT.format("v.ts") + " AS viewed FROM f JOIN v ON v.user_id = f.user_id AND v.ts <= f.ts AND v.ts >= f.ts - INTERVAL 1 HOUR")
op("op_agg_distinct", lambda t: t.events.groupBy("event_type").agg(F.count_distinct("user_id").alias("users")), "SELECT event_type, count(DISTINCT user_id) AS users FROM events GROUP BY event_type")
op("op_agg_approx_distinct", lambda t: t.events.groupBy("event_type").agg(F.approx_count_distinct("user_id").alias("users")))
op("op_agg_percentile", lambda t: t.orders.groupBy("o_orderstatus").agg(F.round(F.median("o_totalprice"), 4).alias("med"), F.round(F.percentile("o_totalprice", 0.9), 4).alias("p90")), "SELECT o_orderstatus, round(median(o_totalprice), 4) AS med, round(quantile_cont(o_totalprice, 0.9), 4) AS p90 FROM orders GROUP BY o_orderstatus")
op("op_agg_percentile_approx", lambda t: t.orders.groupBy("o_orderstatus").agg(F.percentile_approx("o_totalprice", 0.5).alias("med")))
op("op_agg_conditional", lambda t: t.lineitem.groupBy("l_linestatus").agg(F.count_if(col("l_returnflag") == "R").alias("r"), F.round(F.avg(F.when(col("l_returnflag") == "A", col("l_quantity"))), 6).alias("a")), "SELECT l_linestatus, count(*) FILTER (l_returnflag = 'R') AS r, round(avg(l_quantity) FILTER (l_returnflag = 'A'), 6) AS a FROM lineitem GROUP BY l_linestatus")
op("op_pivot", lambda t: t.lineitem.groupBy("l_linestatus").pivot("l_returnflag", ["A", "N", "R"]).agg(F.count(F.lit(1))), "SELECT l_linestatus, count(*) FILTER (l_returnflag = 'A') AS A, count(*) FILTER (l_returnflag = 'N') AS N, count(*) FILTER (l_returnflag = 'R') AS R FROM lineitem GROUP BY l_linestatus")
op("op_rollup", lambda t: t.orders.rollup("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n")), "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY ROLLUP (o_orderstatus, o_orderpriority)")
op("op_grouping_sets", lambda t: t.orders.groupingSets([["o_orderstatus"], ["o_orderpriority"]], "o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n")), "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority))")
op("op_agg_by", lambda t: t.customer.groupBy("c_mktsegment").agg(F.max_by("c_custkey", F.struct("c_acctbal", "c_custkey")).alias("best"), F.min_by("c_custkey", F.struct("c_acctbal", "c_custkey")).alias("worst"), F.bool_or(col("c_acctbal") < 0).alias("any_debt"), F.bool_and(col("c_acctbal") < 0).alias("all_debt")), "SELECT c_mktsegment, arg_max(c_custkey, (c_acctbal, c_custkey)) AS best, arg_min(c_custkey, (c_acctbal, c_custkey)) AS worst, bool_or(c_acctbal < 0) AS any_debt, bool_and(c_acctbal < 0) AS all_debt FROM customer GROUP BY c_mktsegment")
op("op_agg_regression", lambda t: t.lineitem.agg(F.round(F.regr_slope("l_extendedprice", "l_quantity"), 4).alias("slope"), F.round(F.corr("l_extendedprice", "l_quantity"), 6).alias("r"), F.round(F.stddev("l_quantity"), 6).alias("sd")), "SELECT round(regr_slope(l_extendedprice, l_quantity), 4) AS slope, round(corr(l_extendedprice, l_quantity), 6) AS r, round(stddev_samp(l_quantity), 6) AS sd FROM lineitem")
op("op_histogram", lambda t: t.customer.groupBy(F.width_bucket("c_acctbal", F.lit(-1000.0), F.lit(10000.0), F.lit(11)).cast("int").alias("b")).agg(F.count("*").alias("n")), "SELECT CAST(floor((c_acctbal + 1000) / 1000) + 1 AS INTEGER) AS b, count(*) AS n FROM customer GROUP BY 1")


def by_segment():
    return Window.partitionBy("c_mktsegment").orderBy("c_acctbal", "c_custkey")


op(
    "op_window_rank",
    lambda t: t.customer.select("c_custkey", F.rank().over(by_segment()).alias("rk"), F.ntile(4).over(by_segment()).alias("quarter"), F.round(F.percent_rank().over(by_segment()), 6).alias("pr"), F.round(F.cume_dist().over(by_segment()), 6).alias("cd")),
    "SELECT c_custkey, CAST(rank() OVER w AS INTEGER) AS rk, CAST(ntile(4) OVER w AS INTEGER) AS quarter, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd FROM customer WINDOW w AS (PARTITION BY c_mktsegment ORDER BY c_acctbal, c_custkey)",
)
op("op_window_lag", lambda t: t.customer.select("c_custkey", F.lag("c_custkey").over(by_segment()).alias("before"), F.lead("c_custkey").over(by_segment()).alias("after"), F.nth_value("c_custkey", 2).over(by_segment().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("second")), "SELECT c_custkey, lag(c_custkey) OVER w AS before, lead(c_custkey) OVER w AS after, nth_value(c_custkey, 2) OVER (PARTITION BY c_mktsegment ORDER BY c_acctbal, c_custkey ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second FROM customer WINDOW w AS (PARTITION BY c_mktsegment ORDER BY c_acctbal, c_custkey)")
op(
    "op_window_frames",
    lambda t: t.orders.select("o_orderkey", F.round(F.sum("o_totalprice").over(Window.partitionBy("o_custkey").orderBy("o_orderkey").rowsBetween(-2, 0)), 4).alias("three"), F.count("*").over(Window.partitionBy("o_orderstatus").orderBy("o_custkey").rangeBetween(-5, 5)).alias("near")),
    "SELECT o_orderkey, round(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 4) AS three, count(*) OVER (PARTITION BY o_orderstatus ORDER BY o_custkey RANGE BETWEEN 5 PRECEDING AND 5 FOLLOWING) AS near FROM orders",
)
op("op_sort_limit", lambda t: t.part.orderBy(F.desc("p_retailprice"), "p_partkey").offset(10).limit(20).select("p_partkey", "p_retailprice"), "SELECT p_partkey, p_retailprice FROM part ORDER BY p_retailprice DESC, p_partkey LIMIT 20 OFFSET 10")
op("op_set_intersect", lambda t: t.orders.select("o_custkey").intersect(t.customer.where("c_acctbal > 5000").select("c_custkey")), "SELECT o_custkey FROM orders INTERSECT SELECT c_custkey FROM customer WHERE c_acctbal > 5000")
op("op_set_except", lambda t: t.customer.select("c_custkey").exceptAll(t.orders.select("o_custkey")), "SELECT c_custkey FROM customer EXCEPT ALL SELECT o_custkey FROM orders")
op("op_set_union", lambda t: t.region.select(col("r_name").alias("name")).unionByName(t.nation.select(col("n_name").alias("name"))), "SELECT r_name AS name FROM region UNION ALL SELECT n_name FROM nation")
op("op_unpivot", lambda t: t.part.select("p_partkey", col("p_size").cast("double").alias("size"), col("p_retailprice").alias("price")).unpivot(["p_partkey"], ["size", "price"], "attr", "v"), "SELECT p_partkey, 'size' AS attr, CAST(p_size AS DOUBLE) AS v FROM part UNION ALL SELECT p_partkey, 'price', p_retailprice FROM part")
op("op_explode", lambda t: t.embeddings.select("vec_id", F.posexplode("embedding").alias("i", "x")).select("vec_id", "i", F.round(col("x").cast("double"), 6).alias("x")), "SELECT vec_id, CAST(i AS INTEGER) AS i, round(CAST(embedding[i + 1] AS DOUBLE), 6) AS x FROM (SELECT vec_id, embedding, unnest(range(len(embedding))) AS i FROM embeddings)")
op("op_string", lambda t: t.pages.select("page_id", F.upper(F.regexp_extract("url", "://([^/?#]+)", 1)).alias("host"), F.lpad(F.length("url").cast("string"), 5, "0").alias("n"), F.split_part("url", F.lit(":"), F.lit(1)).alias("scheme"), F.levenshtein(F.substring("url", 1, 8), F.lit("https://")).alias("far")), "SELECT page_id, upper(regexp_extract(url, '://([^/?#]+)', 1)) AS host, lpad(CAST(length(url) AS VARCHAR), 5, '0') AS n, split_part(url, ':', 1) AS scheme, levenshtein(url[1:8], 'https://') AS far FROM pages")
op("op_date", lambda t: t.orders.select("o_orderkey", F.dayofweek("o_orderdate").alias("dow"), F.datediff(F.lit("2002-01-01"), "o_orderdate").alias("age"), at(F.date_trunc("month", "o_orderdate")).alias("m"), at(col("o_orderdate") + F.expr("interval 3 days")).alias("due")), f"SELECT o_orderkey, CAST(dayofweek(o_orderdate) + 1 AS INTEGER) AS dow, date_diff('day', CAST(o_orderdate AS DATE), DATE '2002-01-01') AS age, {AT.format('date_trunc(' + chr(39) + 'month' + chr(39) + ', o_orderdate)')} AS m, {AT.format('o_orderdate + INTERVAL 3 DAY')} AS due FROM orders")
op("op_math", lambda t: t.customer.select("c_custkey", F.abs("c_acctbal").alias("a"), F.greatest(col("c_acctbal"), F.lit(0.0)).alias("g"), F.round(F.sqrt(F.abs("c_acctbal")), 6).alias("s"), F.round(F.sin("c_acctbal"), 6).alias("t"), F.round(F.log2(F.abs("c_acctbal") + 1), 6).alias("l")), "SELECT c_custkey, abs(c_acctbal) AS a, greatest(c_acctbal, 0.0) AS g, round(sqrt(abs(c_acctbal)), 6) AS s, round(sin(c_acctbal), 6) AS t, round(log2(abs(c_acctbal) + 1), 6) AS l FROM customer")
op("op_array", lambda t: t.orders.groupBy("o_custkey").agg(F.array_sort(F.collect_set("o_orderpriority")).alias("p")).select("o_custkey", F.size("p").cast("long").alias("n"), F.array_join("p", ",").alias("p"), F.exists("p", lambda x: x.startswith("1")).alias("urgent")), "SELECT o_custkey, len(p) AS n, array_to_string(p, ',') AS p, list_bool_or(list_transform(p, lambda x: starts_with(x, '1'))) AS urgent FROM (SELECT o_custkey, list_sort(list(DISTINCT o_orderpriority)) AS p FROM orders GROUP BY o_custkey)")
op("op_map", lambda t: t.lineitem.groupBy("l_orderkey", "l_linenumber").agg(F.max("l_quantity").alias("q")).groupBy("l_orderkey").agg(F.map_from_entries(F.collect_list(F.struct("l_linenumber", "q"))).alias("m")).select("l_orderkey", F.size(F.map_filter("m", lambda k, v: v > 25)).cast("long").alias("large"), F.array_max(F.map_keys("m")).alias("last")), "SELECT l_orderkey, count(DISTINCT l_linenumber) FILTER (l_quantity > 25) AS large, max(l_linenumber) AS last FROM lineitem GROUP BY l_orderkey")  # a map holds one order's lines
op("op_json", lambda t: t.events.select("event_id", F.get_json_object("props", "$.k").cast("int").alias("k"), F.from_json("props", "k int")["k"].alias("k2"), F.to_json(F.struct("event_id", "event_type")).alias("j"), F.try_variant_get(F.parse_json("props"), "$.k", "int").alias("k3")), "SELECT event_id, CAST(json_extract(props, '$.k') AS INTEGER) AS k, CAST(json_extract(props, '$.k') AS INTEGER) AS k2, CAST(to_json({'event_id': event_id, 'event_type': event_type}) AS VARCHAR) AS j, CAST(json_extract(props, '$.k') AS INTEGER) AS k3 FROM events")
op("op_null", lambda t: t.documents.select("doc_id", "lang").join(t.labels, "doc_id", "left").select("doc_id", F.coalesce("quality", F.lit(-1)).alias("q"), F.nullif("lang", F.lit("en")).alias("foreign_lang")), "SELECT d.doc_id, coalesce(quality, -1) AS q, nullif(lang, 'en') AS foreign_lang FROM documents d LEFT JOIN labels l ON l.doc_id = d.doc_id")
op("op_sample", lambda t: t.orders.sample(0.1, 42).select("o_orderkey"))
op("op_sample_by", lambda t: t.orders.sampleBy("o_orderstatus", {"F": 0.1, "O": 0.2}, 42).select("o_orderkey", "o_orderstatus"))
op("op_bitmap", lambda t: t.orders.groupBy("o_orderstatus", F.bitmap_bucket_number("o_custkey").alias("b")).agg(F.bitmap_count(F.bitmap_construct_agg(F.bitmap_bit_position("o_custkey"))).alias("n")).groupBy("o_orderstatus").agg(F.sum("n").alias("customers")), "SELECT o_orderstatus, count(DISTINCT o_custkey) AS customers FROM orders GROUP BY o_orderstatus")


def recursion(t: Tables) -> DataFrame:
    """Spans of the line numbers of orders by width."""
    t.lineitem.createOrReplaceTempView("recursion_lines")
    ends = "select distinct l_linenumber - 1 as lo, (select max(l_linenumber) from recursion_lines) as m from recursion_lines"
    return t.spark.sql(f"with recursive w(width, lo, m) as (select 1, lo, m from ({ends}) union all select width + 1, lo, m from w where lo + width < m) select width, count(*) as n from w group by width")


op("op_recursion", recursion, "WITH RECURSIVE w(width, lo, m) AS (SELECT 1, lo, m FROM (SELECT DISTINCT l_linenumber - 1 AS lo FROM lineitem), (SELECT max(l_linenumber) AS m FROM lineitem) UNION ALL SELECT width + 1, lo, m FROM w WHERE lo + width < m) SELECT width, count(*) AS n FROM w GROUP BY width")


def bucketed(t: Tables) -> DataFrame:
    import uuid

    a = formats.bucketed(t.orders.select("o_orderkey", "o_orderstatus"), "o_orderkey", f"b_orders_{uuid.uuid4().hex}")
    b = formats.bucketed(t.lineitem.select("l_orderkey", "l_quantity"), "l_orderkey", f"b_lines_{uuid.uuid4().hex}")
    return a.join(b, col("o_orderkey") == col("l_orderkey")).groupBy("o_orderstatus").agg(F.sum("l_quantity").alias("qty"))


op("op_bucketed_join", bucketed, "SELECT o_orderstatus, sum(l_quantity) AS qty FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_orderstatus")

# User-defined functions


def sql_surface(t: Tables) -> DataFrame:
    catalog.register(t.spark, t.sf_dir, ("customer",))
    udfs.register_sql(t.spark)
    return t.spark.sql("select c_mktsegment, round(score_mass(slice(s, 2, 100), s, 10), 6) as mass from (select c_mktsegment, reverse(array_sort(collect_list(c_acctbal + 1000))) as s from customer group by c_mktsegment)")


op("udf_sql_score_mass", sql_surface, "WITH r AS (SELECT c_mktsegment, c_acctbal + 1000 AS s, row_number() OVER (PARTITION BY c_mktsegment ORDER BY c_acctbal DESC) AS k FROM customer) SELECT c_mktsegment, round(sum(s) FILTER (k BETWEEN 2 AND 11) / sum(s) FILTER (k <= 10), 6) AS mass FROM r GROUP BY c_mktsegment")
op("udf_black_box", lambda t: t.customer.select("c_custkey", F.round(udfs.black_box(lambda a: a * 2 + 1)(col("c_acctbal")), 4).alias("score")), "SELECT c_custkey, round(c_acctbal * 2 + 1, 4) AS score FROM customer")
op("udf_partial_top", lambda t: top.top_n(udfs.partial_top(t.customer.select("c_mktsegment", col("c_custkey").alias("item_id"), col("c_acctbal").alias("score")), 20, ["c_mktsegment"]), ["c_mktsegment"], 20).select("c_mktsegment", "item_id", "rk"), "SELECT c_mktsegment, c_custkey AS item_id, CAST(rank() OVER (PARTITION BY c_mktsegment ORDER BY c_acctbal DESC) AS INTEGER) AS rk FROM customer QUALIFY rk <= 20")
SIZES = "SELECT p_brand AS brand, count(DISTINCT p_size) AS m FROM part GROUP BY p_brand"
op("udtf_intervals", lambda t: t.part.groupBy(col("p_brand").alias("brand")).agg(F.count_distinct("p_size").cast("int").alias("m")).lateralJoin(udfs.EnumerateIntervals(col("m").outer())).select("brand", "lo", "hi", "width"), f"SELECT brand, CAST(lo AS INTEGER) AS lo, CAST(hi AS INTEGER) AS hi, CAST(hi - lo + 1 AS INTEGER) AS width FROM (SELECT brand, m, unnest(range(m)) AS lo FROM ({SIZES})) JOIN (SELECT brand AS b, unnest(range(m)) AS hi FROM ({SIZES})) ON b = brand AND lo <= hi")


def explained(t: Tables) -> DataFrame:
    """The predicates of the cluster that each month and priority of orders makes."""
    span = lambda name, c: F.concat(F.lit(f"{name}#"), c.cast("string"), F.lit("-"), c.cast("string"))
    ids = t.orders.select(F.concat_ws("&", span("omonth", F.month("o_orderdate") - 1), span("prio", F.substring("o_orderpriority", 1, 1).cast("int") - 1)).alias("cluster_id")).distinct()
    return ids.lateralJoin(udfs.ExplainCluster(col("cluster_id").outer())).select("cluster_id", "attr", "lo", "hi")


PAIRS = "SELECT DISTINCT CAST(month(o_orderdate) - 1 AS INTEGER) AS m, CAST(o_orderpriority[1:1] AS INTEGER) - 1 AS p FROM orders"
op("udtf_explain_cluster", explained, " UNION ALL ".join(f"SELECT 'omonth#' || m || '-' || m || '&prio#' || p || '-' || p AS cluster_id, '{a}' AS attr, {x} AS lo, {x} AS hi FROM ({PAIRS})" for a, x in (("omonth", "m"), ("prio", "p"))))


def sql_ndcg(t: Tables) -> DataFrame:
    udfs.register_sql(t.spark)
    t.customer.createOrReplaceTempView("customer")
    return t.spark.sql("select c_mktsegment, round(ndcg_mean(slice(s, 2, 100), s, 10), 6) as gain from (select c_mktsegment, reverse(array_sort(collect_list(c_acctbal + 1000))) as s from customer group by c_mktsegment)")


op("udf_sql_ndcg_mean", sql_ndcg, "WITH r AS (SELECT c_mktsegment, c_acctbal + 1000 AS s, row_number() OVER (PARTITION BY c_mktsegment ORDER BY c_acctbal DESC) AS k FROM customer), o AS (SELECT c_mktsegment, k - 1 AS k, s FROM r WHERE k BETWEEN 2 AND 11), g AS (SELECT c_mktsegment, r.k, sum(coalesce(o.s, 0) / greatest(1.0, log2(r.k))) OVER w / sum(r.s / greatest(1.0, log2(r.k))) OVER w AS x FROM r LEFT JOIN o USING (c_mktsegment, k) WHERE r.k <= 10 WINDOW w AS (PARTITION BY c_mktsegment ORDER BY r.k)) SELECT c_mktsegment, round(avg(x), 6) AS gain FROM g GROUP BY c_mktsegment")


def stream(t: Tables) -> DataFrame:
    return streams.event_stream(t.spark, t.sf_dir)


op("stream_tumbling", lambda t: streams.drained(streams.tumbling(stream(t)), "complete").withColumn("start", at("start")), f"SELECT {AT.format('time_bucket(INTERVAL 1 HOUR, ts)')} AS start, event_type, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY ALL")
op("stream_sliding", lambda t: streams.drained(streams.sliding(stream(t)), "complete").withColumn("start", at("start")), f"SELECT {AT.format('time_bucket(INTERVAL 1 HOUR, ts) - i * INTERVAL 1 HOUR')} AS start, count(*) AS n, count(*) FILTER (event_type = 'purchase') AS faves, round(count(*) FILTER (event_type = 'purchase') / CAST(count(*) AS DOUBLE), 6) AS share FROM events, range(2) r(i) GROUP BY 1")
op("stream_session", lambda t: streams.closed_sessions(stream(t)).withColumn("start", at("start")), f"WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS b FROM events), s AS (SELECT user_id, ts, sum(b) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM g) SELECT user_id, {AT.format('min(ts)')} AS start, count(*) AS n FROM s GROUP BY user_id, k")
op("stream_dedup", lambda t: streams.drained(streams.distinct_faves(stream(t))).withColumn("day", col("day").cast("string")), "SELECT DISTINCT user_id, CAST(CAST(ts AS DATE) AS VARCHAR) AS day, CAST(json_extract(props, '$.k') AS INTEGER) AS k FROM events WHERE event_type = 'purchase'")
op("stream_interval_join", lambda t: streams.drained(streams.faves_after_views(stream(t), late="40 days")).select("event_id", at("viewed").alias("viewed")), ORACLES["op_join_interval"])
op("stream_static_join", lambda t: streams.drained(streams.with_labels(stream(t), t.spark.createDataFrame([("purchase", 2), ("signup", 1)], "event_type string, weight int"))), "SELECT event_id, event_type, CASE event_type WHEN 'purchase' THEN 2 ELSE 1 END AS weight FROM events WHERE event_type IN ('purchase', 'signup')")


def grid_of_stream(t: Tables) -> DataFrame:
    from rankscope.operators.buckets import attr_domains

    scored = lambda e: e.select(col("event_id").alias("item_id"), "event_type", col("value").alias("score"))
    domains = attr_domains(scored(t.events), {"event_type": "unordered"})
    return stream_grid.stream_lists(scored(stream(t)), domains, 20).select("pos", "item_id", "rk")


op("stream_grid", grid_of_stream, "SELECT CAST(pos AS INTEGER) AS pos, event_id AS item_id, CAST(rank() OVER (PARTITION BY event_type ORDER BY value DESC) AS INTEGER) AS rk FROM (SELECT *, dense_rank() OVER (ORDER BY event_type) - 1 AS pos FROM events) QUALIFY rk <= 20")


def late_rows(t: Tables) -> DataFrame:
    """Half of the events come a batch late; with a watermark of two hours only windows that are still open take any of them."""
    rows = t.events.withColumn("ts", col("ts").cast("timestamp"))
    middle = rows.agg(F.date_trunc("hour", F.expr("timestamp_micros(cast((min(unix_micros(ts)) + max(unix_micros(ts))) / 2 as bigint))")).alias("m")).first().m
    return streams.drained(streams.counted_in_time(streams.late_stream(rows, middle), "2 hours")).withColumn("start", at("start"))


op("stream_late", late_rows, f"WITH b AS (SELECT max(ts) AS hi, date_trunc('hour', make_timestamp(CAST(floor((epoch_us(min(ts)) + epoch_us(max(ts))) / 2) AS BIGINT))) AS m FROM events), w AS (SELECT time_bucket(INTERVAL 1 HOUR, ts) AS s, ts FROM events) SELECT {AT.format('s')} AS start, count(*) AS n FROM w, b WHERE s + INTERVAL 1 HOUR <= hi - INTERVAL 2 HOUR AND ts >= m GROUP BY s")


def clusters_of_stream(t: Tables) -> DataFrame:
    """Clusters built anew after each batch of a stream of scored profiles; the last ones are those of the whole table."""
    from rankscope.operators import buckets
    from rankscope.plans import registry
    from rankscope.plans.staging import shared_dir, staged
    from rankscope.sources.catalog import PROFILE_KINDS

    scored = registry.by_ext(t.spark, t.sf_dir).select("item_id", "score", *PROFILE_KINDS)
    domains = buckets.attr_domains(scored, PROFILE_KINDS)
    path = f"{shared_dir(t.spark)}/scored-{uuid.uuid4().hex}"
    for part in (0, 1):
        scored.where(col("item_id") % 2 == part).coalesce(1).write.mode("append").parquet(path)
    seen: list[DataFrame] = []
    refresh = lambda lists, epoch: seen.append(staged(pipeline.clusters_of_lists(lists, domains, pipeline.PERF), f"clusters{epoch}"))
    stream_grid.stream_lists(t.spark.readStream.schema(scored.schema).option("maxFilesPerTrigger", 1).parquet(path), domains, 100, refresh)
    return seen[-1].select("cluster_id", col("dim").cast("int").alias("dim"), "hits", "label")


op("stream_clusters", clusters_of_stream, f"SELECT cluster_id, dim, hits, label FROM ({registry.ORACLES['clusters_perf']})")
