"""The given tables and the views derived from them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")

ORDERED, UNORDERED = "ordered", "unordered"
#: Clustering attributes of the order profile, in the order in which dimensions are added.
PROFILE_KINDS = {
    "totalprice": ORDERED,
    "oyear": ORDERED,
    "omonth": ORDERED,
    "status": UNORDERED,
    "prio": ORDERED,
    "acctbal": ORDERED,
    "segment": UNORDERED,
    "region": UNORDERED,
    "nlines": ORDERED,
    "qty": ORDERED,
    "ext": ORDERED,
    "maxdisc": ORDERED,
    "maxtax": ORDERED,
    "nparts": ORDERED,
    "nret": ORDERED,
    "nopen": ORDERED,
    "maxsize": ORDERED,
}
RATINGS = [f"rtg_{side}{i}" for side in "ao" for i in range(8)]
RESTAURANT_KINDS = {"price": ORDERED, **dict.fromkeys(RATINGS, ORDERED)}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def register(spark: SparkSession, sf_dir: str, names: tuple[str, ...] = TABLES) -> None:
    """Temporary views of the given tables, for the SQL surface."""
    for n in names:
        table(spark, sf_dir, n).createOrReplaceTempView(n)


def order_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One item an order with lines: the stand-in for profiles with many attributes.

    Lines are summed up by order before anything joins them, so that only orders meet the
    dimension tables; sums go through decimals and do not depend on the order of rows.
    """
    t = lambda n: table(spark, sf_dir, n)
    lines = t("lineitem").select("l_orderkey", "l_partkey", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus")
    parts = t("part").select("p_partkey", "p_size", "p_retailprice")
    per = (
        lines.join(parts, lines.l_partkey == parts.p_partkey)
        .groupBy("l_orderkey")
        .agg(
            F.count("*").alias("nlines"),
            F.count_distinct("l_partkey").alias("nparts"),
            F.sum("l_quantity").alias("qty"),
            F.sum(F.col("l_extendedprice").cast("decimal(12,2)")).cast("double").alias("ext"),
            F.max("l_discount").alias("maxdisc"),
            F.max("l_tax").alias("maxtax"),
            F.count_if(F.col("l_returnflag") == "R").alias("nret"),
            F.count_if(F.col("l_linestatus") == "O").alias("nopen"),
            F.max("p_size").alias("maxsize"),
            F.round(F.sum(F.col("p_retailprice").cast("decimal(12,4)")).cast("double") / F.count("*"), 4).alias("avgret"),
        )
    )
    people = t("customer").join(t("nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(t("region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return (
        t("orders")
        .join(per, F.col("o_orderkey") == F.col("l_orderkey"))
        .join(people, F.col("o_custkey") == F.col("c_custkey"))
        .select(
            F.col("o_orderkey").alias("item_id"),
            F.col("o_totalprice").alias("totalprice"),
            F.year("o_orderdate").alias("oyear"),
            F.month("o_orderdate").alias("omonth"),
            F.col("o_orderstatus").alias("status"),
            F.substring("o_orderpriority", 1, 1).cast("int").alias("prio"),
            F.col("c_acctbal").alias("acctbal"),
            F.col("c_mktsegment").alias("segment"),
            F.col("r_name").alias("region"),
            "nlines", "qty", "ext", "maxdisc", "maxtax", "nparts", "nret", "nopen", "maxsize",
            (F.col("nret") > 0).alias("has_return"),
            (F.col("o_orderstatus") == "O").alias("is_open"),
            F.col("n_name").alias("nation"),
            "avgret",
            (F.col("n_nationkey") % 5).cast("double").alias("nx"),
            F.floor(F.col("n_nationkey") / 5).cast("double").alias("ny"),
        )
    )


def restaurants(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One item a part, with a price band and mean ratings by eight age bands and eight occupations of raters.

    Orders meet their raters before the lines, and lines go to their part as they are: partial means
    of sixteen groups would be wider than the lines, of which a task has few of the same part.
    """
    t = lambda n: table(spark, sf_dir, n)
    ends = t("part").agg(F.min("p_retailprice").alias("lo"), F.max("p_retailprice").alias("hi"))
    price = t("part").join(F.broadcast(ends)).select(F.col("p_partkey").alias("item_id"), (F.least(F.lit(4), F.floor((F.col("p_retailprice") - F.col("lo")) * 5 / (F.col("hi") - F.col("lo")))) + 1).cast("int").alias("price"))
    people = t("customer").select("c_custkey", F.greatest(F.lit(0), F.least(F.lit(7), F.floor((F.col("c_acctbal") + 1000) * 8 / 11000))).cast("int").alias("age"), (F.col("c_nationkey") % 8).cast("int").alias("job"))
    orders = t("orders").select("o_orderkey", "o_custkey").join(people, F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", "age", "job")
    rated = (
        t("lineitem").select("l_orderkey", "l_partkey", F.ceil(F.col("l_quantity") / 10).alias("stars"))
        .join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
        .select("l_partkey", "stars", "age", "job")
        .repartition("l_partkey")
    )
    mean = lambda side, i: F.round(F.avg(F.when(F.col(side) == i, F.col("stars"))), 0)
    means = rated.groupBy("l_partkey").agg(*[mean("age", i).alias(f"rtg_a{i}") for i in range(8)], *[mean("job", i).alias(f"rtg_o{i}") for i in range(8)])
    return price.join(means, F.col("item_id") == F.col("l_partkey"), "left").drop("l_partkey")


def search_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row a search: a user's day of events; purchases are faves of list positions, signups of groups of ten."""
    k = F.get_json_object("props", "$.k").cast("int")
    return (
        table(spark, sf_dir, "events")
        .groupBy("user_id", F.to_date("ts").alias("day"))
        .agg(
            F.count("*").alias("n_events"),
            F.sort_array(F.collect_set(F.when(F.col("event_type") == "purchase", k))).alias("faved_positions"),
            F.sort_array(F.collect_set(F.when(F.col("event_type") == "signup", F.floor(k / 10).cast("int")))).alias("faved_groups"),
        )
        .select(F.concat_ws("@", F.col("user_id").cast("string"), F.col("day").cast("string")).alias("search_id"), "user_id", (F.col("user_id") % 4).cast("int").alias("treatment"), "faved_positions", "faved_groups", "n_events")
    )
