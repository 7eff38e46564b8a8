"""Joins, windows, groupings and set operations on the given tables, as users of link data need them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from fragrank.sources.tables import read_table


def semi_anti(spark: SparkSession, sf_dir: str) -> DataFrame:
    """brand, sold, unsold: parts with and without an order line."""
    part, lines = read_table(spark, sf_dir, "part"), read_table(spark, sf_dir, "lineitem").select(F.col("l_partkey").alias("p_partkey"))
    sold = part.join(lines, "p_partkey", "left_semi").withColumn("sold", F.lit(1))
    unsold = part.join(lines, "p_partkey", "left_anti").withColumn("sold", F.lit(0))
    both = sold.unionByName(unsold)
    return both.groupBy("p_brand").agg(F.sum("sold").alias("sold"), F.sum(1 - F.col("sold")).alias("unsold"))


def as_of_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """event_id, last_purchase: each click's newest earlier purchase of the same user, by one window instead of a range join."""
    events = read_table(spark, sf_dir, "events").select("user_id", "ts", "event_id", "event_type")
    order = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    bought = F.when(F.col("event_type") == "purchase", F.col("event_id"))
    return events.select("event_id", "event_type", F.last(bought, ignorenulls=True).over(order).alias("last_purchase")).where("event_type = 'click'").drop("event_type")


def interval_join(spark: SparkSession, sf_dir: str, minutes: int = 60) -> DataFrame:
    """click_id, purchases of the same user within an hour after the click; users and hours key the join."""
    events = read_table(spark, sf_dir, "events").select("user_id", F.unix_timestamp(F.col("ts").cast("timestamp")).alias("s"), "event_id", "event_type")
    span = minutes * 60
    clicks = events.where("event_type = 'click'").select("user_id", F.col("event_id").alias("click_id"), F.col("s").alias("from"), F.explode(F.array(F.floor(F.col("s") / span), F.floor(F.col("s") / span) + 1)).alias("slot"))
    bought = events.where("event_type = 'purchase'").select("user_id", F.col("s").alias("at"), F.floor(F.col("s") / span).alias("slot"))
    met = clicks.join(bought, ["user_id", "slot"]).where((F.col("at") >= F.col("from")) & (F.col("at") < F.col("from") + span))
    return met.groupBy("click_id").agg(F.count("*").alias("purchases"))


def lateral_top(spark: SparkSession, sf_dir: str, k: int = 2) -> DataFrame:
    """o_custkey, o_orderkey, o_totalprice, rank: each customer's k dearest orders, by a lateral join that the optimizer turns into a window."""
    orders = read_table(spark, sf_dir, "orders").select("o_custkey", "o_orderkey", "o_totalprice")
    mine = orders.where(F.col("o_custkey") == F.col("c_custkey").outer()).orderBy(F.desc("o_totalprice"), "o_orderkey").limit(k)
    found = read_table(spark, sf_dir, "customer").select("c_custkey").lateralJoin(mine).drop("c_custkey")
    best = Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return found.withColumn("rank", F.row_number().over(best))


def windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ranks, neighbours and a running sum of each supplier nation's parts sold by day."""
    lines = read_table(spark, sf_dir, "lineitem").select("l_suppkey", F.date_format("l_shipdate", "yyyy-MM-dd").alias("day"), "l_quantity")
    nations = read_table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), F.col("s_nationkey").alias("nation"))
    daily = lines.join(nations, "l_suppkey").groupBy("nation", "day").agg(F.sum("l_quantity").alias("sold"))
    order, size = Window.partitionBy("nation").orderBy("day"), Window.partitionBy("nation").orderBy(F.desc("sold"), "day")
    return daily.select(
        "nation", "day", "sold",
        F.rank().over(Window.partitionBy("nation").orderBy(F.desc("sold"))).alias("rank"),
        F.ntile(4).over(size).alias("quarter"),
        (F.col("sold") - F.lag("sold").over(order)).alias("change"),
        F.sum("sold").over(order.rowsBetween(Window.unboundedPreceding, 0)).alias("so_far"),
    )


def groupings(spark: SparkSession, sf_dir: str, mode: str) -> DataFrame:
    """l_returnflag, l_linestatus, level, n, quantity by rollup or cube."""
    lines = read_table(spark, sf_dir, "lineitem")
    grouped = lines.rollup("l_returnflag", "l_linestatus") if mode == "rollup" else lines.cube("l_returnflag", "l_linestatus")
    return grouped.agg(F.grouping_id().cast("long").alias("level"), F.count("*").alias("n"), F.sum("l_quantity").alias("quantity"))


def pivoted(spark: SparkSession, sf_dir: str) -> DataFrame:
    """nation, and a column of line counts for each return flag."""
    lines = read_table(spark, sf_dir, "lineitem").join(read_table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), "s_nationkey"), "l_suppkey")
    out = lines.groupBy("s_nationkey").pivot("l_returnflag", ["A", "N", "R"]).count()
    return out.select("s_nationkey", *[F.coalesce(c, F.lit(0)).alias(f"n_{c}") for c in ("A", "N", "R")])


def set_operation(spark: SparkSession, sf_dir: str, how: str) -> DataFrame:
    """partkey of the parts of large lines and of late lines, combined; with ALL, as often as they stand."""
    lines = read_table(spark, sf_dir, "lineitem")
    a = lines.where("l_quantity >= 30").select(F.col("l_partkey").alias("partkey"))
    b = lines.where("l_shipdate >= timestamp_ntz '1997-01-01 00:00:00'").select(F.col("l_partkey").alias("partkey"))
    ways = {"union": lambda: a.union(b).distinct(), "union_all": lambda: a.union(b), "intersect": lambda: a.intersect(b), "intersect_all": lambda: a.intersectAll(b), "except": lambda: a.subtract(b), "except_all": lambda: a.exceptAll(b)}
    return ways[how]().groupBy("partkey").agg(F.count("*").alias("n"))


def json_paths(spark: SparkSession, sf_dir: str) -> DataFrame:
    """k, n, total of the events' properties."""
    events = read_table(spark, sf_dir, "events").select(F.from_json("props", "k long")["k"].alias("k"), "value")
    return events.groupBy("k").agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total"))


def array_functions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """vec_id, norm, largest, at, positive of each embedding by higher-order functions."""
    v = F.transform("embedding", lambda x: x.cast("double"))
    return read_table(spark, sf_dir, "embeddings").select(
        "vec_id",
        F.round(F.sqrt(F.aggregate(v, F.lit(0.0), lambda s, x: s + x * x)), 6).alias("norm"),
        F.round(F.array_max(v), 6).alias("largest"),
        F.array_position("embedding", F.array_max("embedding")).alias("at"),
        F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("positive"),
    )


def quantiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    """priority, q1, med, q3, n of order prices."""
    q = lambda p: F.round(F.percentile("o_totalprice", F.lit(p)), 4)
    return read_table(spark, sf_dir, "orders").groupBy("o_orderpriority").agg(q(0.25).alias("q1"), q(0.5).alias("med"), q(0.75).alias("q3"), F.count("*").alias("n"))


def range_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """low, high, parts: parts in bands of price; the bands are a few literal rows."""
    bands = spark.createDataFrame([(0.0, 925.0), (925.0, 950.0), (950.0, 990.0), (990.0, 1e9)], "low double, high double")
    part = read_table(spark, sf_dir, "part").select("p_retailprice")
    met = part.join(F.broadcast(bands), (F.col("p_retailprice") >= F.col("low")) & (F.col("p_retailprice") < F.col("high")))
    return met.groupBy("low", "high").agg(F.count("*").alias("parts"))
