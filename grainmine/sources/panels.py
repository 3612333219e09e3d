"""Price panels as event sequences: the class of change of an instrument's mean price against its day before."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from grainmine.functions.calendar import Calendar, with_ticks
from grainmine.sources.events import read


def change_class(change: Column, before: Column) -> Column:
    """1..7: (-inf,-5] (-5,-3] (-3,0) {0} (0,3) [3,5) [5,inf) per cent, by whole numbers: hundredfold change against multiples of the price before."""
    return F.when(change <= -5 * before, 1).when(change <= -3 * before, 2).when(change < 0, 3).when(change == 0, 4).when(change < 3 * before, 5).when(change < 5 * before, 6).otherwise(7)


def panel(prices: DataFrame, cal: Calendar) -> DataFrame:
    """(instrument, day, price) -> one event an instrument and working day that has a price on an earlier one.

    Prices count in whole cents, their mean is rounded half up in whole numbers and so is the change, so that classes
    do not hang on the last bit of a sum.  Further columns tell instruments of one name apart.
    """
    own = [c for c in prices.columns if c not in ("day", "price")]
    days = prices.groupBy(*own, "day").agg(F.sum(F.round(F.col("price") * 100).cast("bigint")).alias("total"), F.count("*").alias("n"))
    daily = with_ticks(days.withColumn("ts", F.col("day").cast("timestamp_ntz")), cal, ["b-day"]).where("k_bday is not null")
    daily = daily.withColumn("cents", F.expr("(2 * total + n) div (2 * n)"))
    before = F.lag("cents").over(Window.partitionBy(*own).orderBy("k_bday"))
    moved = daily.withColumn("before", before).where("before is not null and before <> 0")
    kind = change_class(100 * (F.col("cents") - F.col("before")), F.col("before"))
    etype = F.concat("instrument", F.lit(":"), kind.cast("string"))
    return moved.select(F.lit(0).cast("bigint").alias("seq_id"), F.xxhash64("instrument", "k_bday").alias("event_id"), "ts", etype.alias("etype"))


def brand_prices(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = read(spark, sf_dir, "lineitem").select("l_partkey", "l_extendedprice", "l_shipdate")
    parts = read(spark, sf_dir, "part").select("p_partkey", "p_brand")
    rows = lines.join(parts, lines["l_partkey"] == parts["p_partkey"])
    return rows.select(F.col("p_brand").alias("instrument"), F.to_date("l_shipdate").alias("day"), F.col("l_extendedprice").alias("price"))


def nation_segment_prices(spark: SparkSession, sf_dir: str) -> DataFrame:
    orders = read(spark, sf_dir, "orders").select("o_custkey", "o_totalprice", "o_orderdate")
    customers = read(spark, sf_dir, "customer").select("c_custkey", "c_nationkey", "c_mktsegment")
    rows = orders.join(customers, orders["o_custkey"] == customers["c_custkey"])
    name = F.concat(F.lit("n"), F.col("c_nationkey").cast("string"), F.lit("/"), F.col("c_mktsegment"))
    return rows.select(name.alias("instrument"), F.to_date("o_orderdate").alias("day"), F.col("o_totalprice").alias("price"))


def priority_prices(spark: SparkSession, sf_dir: str) -> DataFrame:
    orders = read(spark, sf_dir, "orders")
    return orders.select(F.col("o_orderpriority").alias("instrument"), F.to_date("o_orderdate").alias("day"), F.col("o_totalprice").alias("price"))


def brand_panel(spark: SparkSession, sf_dir: str, cal: Calendar) -> DataFrame:
    return panel(brand_prices(spark, sf_dir), cal)


def nation_segment_panel(spark: SparkSession, sf_dir: str, cal: Calendar) -> DataFrame:
    return panel(nation_segment_prices(spark, sf_dir), cal)


def priority_panel(spark: SparkSession, sf_dir: str, cal: Calendar) -> DataFrame:
    return panel(priority_prices(spark, sf_dir), cal)


def wide_panel(spark: SparkSession, sf_dir: str, cal: Calendar) -> DataFrame:
    """All three panels as one sequence, made in one pass over their prices."""
    sources = (brand_prices, nation_segment_prices, priority_prices)
    brands, nations, priorities = (f(spark, sf_dir).withColumn("source", F.lit(n)) for n, f in enumerate(sources))
    return panel(brands.unionByName(nations).unionByName(priorities), cal)
