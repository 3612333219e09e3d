"""Event tables: (seq_id, event_id, ts, etype), one row a distinct (sequence, type, instant)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

EVENT_COLUMNS = ("seq_id", "event_id", "ts", "etype")


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def normalize_events(df: DataFrame, seq_id: Column, ts: Column, etype: Column, event_id: Column) -> DataFrame:
    """The event view of a table; of equal (sequence, type, instant) rows the least id stays, rows without type or instant go."""
    rows = df.select(seq_id.cast("bigint").alias("seq_id"), event_id.cast("bigint").alias("event_id"), ts.cast("timestamp_ntz").alias("ts"), etype.alias("etype"))
    return rows.where("ts is not null and etype is not null").groupBy("seq_id", "ts", "etype").agg(F.min("event_id").alias("event_id")).select(*EVENT_COLUMNS)


def user_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One sequence a user."""
    return normalize_events(read(spark, sf_dir, "events"), F.col("user_id"), F.col("ts"), F.col("event_type"), F.col("event_id"))


def detailed_user_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A wider alphabet: the type with the tens of the number in the properties."""
    tens = F.floor(F.get_json_object("props", "$.k").cast("int") / 10).cast("string")
    return normalize_events(read(spark, sf_dir, "events"), F.col("user_id"), F.col("ts"), F.concat_ws(":", "event_type", tens), F.col("event_id"))


def order_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One sequence a customer, many simultaneous events."""
    return normalize_events(read(spark, sf_dir, "orders"), F.col("o_custkey"), F.col("o_orderdate"), F.col("o_orderpriority"), F.col("o_orderkey"))


def turn_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Integer time without a calendar: the turn counts as seconds."""
    turn = F.make_timestamp_ntz(F.lit(1970), F.lit(1), F.lit(1), F.lit(0), F.lit(0), F.lit(0)) + F.make_dt_interval(F.lit(0), F.lit(0), F.lit(0), F.col("turn"))
    rows = read(spark, sf_dir, "conversations")
    return normalize_events(rows, F.col("conv_id"), turn, F.col("role"), F.col("conv_id") * 1_000_000 + F.col("turn"))


def with_type_ids(events: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Events with integer types, and the dictionary (type_id, type_name) in name order.

    The alphabet is a driver-size table: one window over its names, and a broadcast back.
    """
    names = events.select(F.col("etype").alias("type_name")).distinct()
    types = names.select((F.row_number().over(Window.partitionBy(F.lit(0)).orderBy("type_name")) - 1).cast("int").alias("type_id"), "type_name")
    coded = events.join(F.broadcast(types), events["etype"] == types["type_name"]).select("seq_id", "event_id", "ts", F.col("type_id").alias("etype"))
    return coded, types
