"""Stage tables in the cluster's shared folder."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """A new folder below the session's checkpoint folder; a local one where none is set and all tasks run in this process."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        base = f"file://{tempfile.gettempdir()}/grainmine-checkpoints"
    return f"{base.rstrip('/')}/grainmine-{uuid.uuid4().hex}"


def materialise(df: DataFrame, codec: str = "zstd") -> DataFrame:
    """Write once to the shared folder and read back: cuts lineage and survives the loss of executors."""
    spark = df.sparkSession
    path = shared_dir(spark)
    df.write.option("compression", codec).parquet(path)
    table = spark.read.schema(df.schema).parquet(path)
    table._kept_at = path
    return table


def delete_folder(spark: SparkSession, path: str) -> None:
    """Delete a folder of the shared one that nothing still to run reads."""
    place = spark._jvm.org.apache.hadoop.fs.Path(path)
    place.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(place, True)


def discard(*tables: DataFrame) -> None:
    """Delete materialised tables that nothing still to run reads."""
    for table in tables:
        delete_folder(table.sparkSession, table._kept_at)


def write_bucketed(events: DataFrame, path: str, days: int = 1) -> None:
    """The event layout for large sequences: one folder a time bucket, sorted by type and time within files."""
    from pyspark.sql import functions as F

    bucket = F.floor(F.unix_date(F.to_date("ts")) / days).cast("int").alias("day_bucket")
    events.select("*", bucket).repartition("day_bucket").sortWithinPartitions("etype", "ts").write.partitionBy("day_bucket").parquet(path)
