"""Streams: a stateful matcher that finalises anchors when the watermark passes their horizon, windows, and an interval join.

Event time needs a TIMESTAMP: wall-clock instants are read as such in the session's zone, which must be UTC.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import groupby

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.stateful_processor import StatefulProcessor, StatefulProcessorHandle

from grainmine.functions.calendar import Calendar, with_ticks
from grainmine.plans.automaton import Event, of_skeleton, relabel, run
from grainmine.plans.propagate import propagate
from grainmine.plans.skeleton import Skeleton
from grainmine.sources.storage import delete_folder, shared_dir

#: Least width of the buckets that a stream's state is split into.
BUCKET_SECONDS = 86_400
ROCKS = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"


def read_events(spark: SparkSession, sf_dir: str, delay: str = "1 hour") -> DataFrame:
    """The events file as a stream with event time ``at`` and a watermark."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    rows = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").option("recursiveFileLookup", "false").parquet(sf_dir)
    rows = rows.select(F.col("user_id").alias("seq_id"), "event_id", "ts", F.col("event_type").alias("etype"))
    return rows.withColumn("at", F.col("ts").cast("timestamp")).withWatermark("at", delay)


#: Groups of sequences that a time bucket's state is split into; each is read and written as a whole.
SHARDS = 64
REPORTED = "seq_id bigint, anchor bigint, matched boolean"


def matcher(skeleton: Skeleton, types: dict, grans: list[str], horizon: int, width: int) -> type:
    """A processor of one (shard, bucket): it holds the events that the bucket's anchors see and reports each anchor once."""
    ticks = [f"k_{g.replace('-', '')}" for g in grans]
    held = ["seq_id", "event_id", "us", "etype", "anchors", *ticks]
    due = lambda us: us // 1000 + horizon * 1000 + 1

    def rows_of(out: list[tuple]) -> pd.DataFrame:
        return pd.DataFrame(out, columns=["seq_id", "anchor", "matched"]).astype({"seq_id": "int64", "anchor": "int64", "matched": "bool"})

    def packed(frame: pd.DataFrame) -> tuple[bytes]:
        table = pa.Table.from_pandas(frame[held], preserve_index=False)
        out = pa.BufferOutputStream()
        with pa.ipc.new_stream(out, table.schema) as writer:
            writer.write_table(table)
        return (out.getvalue().to_pybytes(),)

    class Matcher(StatefulProcessor):
        def init(self, handle: StatefulProcessorHandle) -> None:
            self.handle = handle
            self.parts = handle.getListState("events", "part binary")

        def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
            """Late rows never come here: the watermark drops them.  Others wait until their anchors are final."""
            frame = pd.concat(list(rows), ignore_index=True)
            self.parts.appendValue(packed(frame))
            starts = frame.loc[frame["anchors"], "us"]
            if len(starts):
                self.handle.registerTimer(int(due(starts.min())))
            # after the last timer of the bucket's anchors
            self.handle.registerTimer(((int(key[1]) + 1) * width + horizon) * 1000 + 1)
            yield rows_of([])

        def handleExpiredTimer(self, key, timerValues, expiredTimerInfo) -> Iterator[pd.DataFrame]:
            """All anchors whose horizon the watermark has passed; events that no later anchor can see go, at the bucket's end all."""
            now = max(int(timerValues.getCurrentWatermarkInMs()), int(expiredTimerInfo.getExpiryTimeInMs()))
            parts = [pa.ipc.open_stream(p[0]).read_pandas() for p in self.parts.get()]
            out = []
            if parts:
                frame = pd.concat(parts, ignore_index=True).sort_values(["seq_id", "us", "event_id"], ignore_index=True)
                final = frame["anchors"] & (due(frame["us"]) <= now)
                aut = relabel(of_skeleton(skeleton), types)
                seen = frame[frame["seq_id"].isin(frame.loc[final, "seq_id"])] if final.any() else frame[:0]
                columns = [seen[c].tolist() for c in ("seq_id", "event_id", "us", "etype")] + [[None if pd.isna(v) else int(v) for v in seen[c].tolist()] for c in ticks]
                for (seq, rows) in groupby(zip(*columns, final[seen.index].tolist(), strict=True), key=lambda r: r[0]):
                    rows = list(rows)
                    events = [Event(i, us, e, tuple(zip(grans, t, strict=True))) for _, i, us, e, *t, _ in rows]
                    out += [(seq, e.event_id, run(aut, events, e)) for e, r in zip(events, rows, strict=True) if r[-1]]
                waiting = frame.loc[frame["anchors"] & ~final, "us"]
                needed = min(now * 1000, int(waiting.min())) if len(waiting) else now * 1000
                kept = frame[frame["us"] >= needed]
                self.parts.clear()
                if len(kept) and now < ((int(key[1]) + 1) * width + horizon) * 1000 + 1:
                    self.parts.appendValue(packed(kept))
                if len(waiting):
                    self.handle.registerTimer(int(due(waiting.min())))
            yield rows_of(out)

        def close(self) -> None:
            pass

    return Matcher


def match_stream(stream: DataFrame, skeleton: Skeleton, types: dict, cal: Calendar) -> DataFrame:
    """(seq_id, anchor, matched) of every anchor, once its horizon lies behind the watermark.

    State is kept by time bucket and group of sequences: an event goes to its own bucket, and to the one before if that
    one's anchors may reach it.  So a timer reads a bucket and a horizon at most, and one long sequence splits.  Events of
    types that the pattern does not name move the watermark and are not kept.
    """
    grans = skeleton.grans()
    horizon = propagate(skeleton, cal).horizon()
    width = max(horizon, BUCKET_SECONDS)
    own, reached = (F.floor((F.col("us") - back * 1_000_000) / (width * 1_000_000)).cast("bigint") for back in (0, horizon))
    # the condition reads the event time, or it would be moved below the watermark, which all events count for
    stream = stream.where(F.when(F.col("at").isNotNull(), F.col("etype").isin(sorted(set(types.values())))))
    ready = with_ticks(stream, cal, grans).withColumn("us", F.unix_micros("at")).withColumn("bucket", F.explode(F.array_distinct(F.array(own, reached))))
    ready = ready.withColumn("anchors", (F.col("etype") == types[skeleton.root]) & (own == F.col("bucket"))).withColumn("shard", F.pmod(F.xxhash64("seq_id"), F.lit(SHARDS)))
    return ready.groupBy("shard", "bucket").transformWithStateInPandas(statefulProcessor=matcher(skeleton, types, grans, horizon, width)(), outputStructType=REPORTED, outputMode="Append", timeMode="EventTime")


def hourly_counts(stream: DataFrame) -> DataFrame:
    """Events of each type in tumbling hours, each hour once it is final."""
    return stream.groupBy(F.window("at", "1 hour").alias("hour"), "etype").agg(F.count("*").alias("n")).select(F.col("hour.start").cast("timestamp_ntz").alias("hour_start"), "etype", "n")


def sliding_counts(stream: DataFrame) -> DataFrame:
    """Events of each type in hours that begin every half hour, each once it is final."""
    return stream.groupBy(F.window("at", "1 hour", "30 minutes").alias("hour"), "etype").agg(F.count("*").alias("n")).select(F.col("hour.start").cast("timestamp_ntz").alias("window_start"), "etype", "n")


def session_counts(stream: DataFrame, gap: str = "8 hours") -> DataFrame:
    """Events of each session: a sequence's events that follow one another within the gap."""
    return stream.groupBy("seq_id", F.session_window("at", gap).alias("session")).agg(F.count("*").alias("n")).select("seq_id", F.col("session.start").cast("timestamp_ntz").alias("session_start"), "n")


def working_day_counts(stream: DataFrame, cal: Calendar) -> DataFrame:
    """Events of each type in each working day; the day's window carries the watermark."""
    ready = with_ticks(stream, cal, ["b-day"]).where("k_bday is not null")
    return ready.groupBy(F.window("at", "1 day").alias("day"), "k_bday", "etype").agg(F.count("*").alias("n")).select("k_bday", "etype", "n")


def interval_join(left: DataFrame, right: DataFrame, root_type: str, next_type: str, hours: int) -> DataFrame:
    """Two-slot chains between two reads of a stream, by Spark's own interval join: (anchor, follower) within so many hours."""
    a = left.where(F.col("etype") == root_type).select(F.col("seq_id").alias("a_seq"), F.col("event_id").alias("anchor"), F.col("at").alias("a_at"))
    b = right.where(F.col("etype") == next_type).select(F.col("seq_id").alias("b_seq"), F.col("event_id").alias("follower"), F.col("at").alias("b_at"))
    within = (F.col("a_seq") == F.col("b_seq")) & (F.col("b_at") >= F.col("a_at")) & (F.col("b_at") <= F.col("a_at") + F.expr(f"interval {hours} hours")) & (F.col("anchor") != F.col("follower"))
    return a.join(b, within).select("anchor", "follower")


def replay(out: DataFrame) -> DataFrame:
    """Run a stream over all that is there and return what it wrote."""
    return replay_counted(out)[0]


def replay_counted(out: DataFrame) -> tuple[DataFrame, int]:
    """As ``replay``, with the number of late rows that stateful operators dropped (rows of partial counts where Spark counts first)."""
    spark = out.sparkSession
    base = shared_dir(spark)
    query = out.writeStream.format("parquet").option("path", f"{base}/rows").option("checkpointLocation", f"{base}/state").outputMode("append").trigger(availableNow=True).start()
    query.awaitTermination()
    delete_folder(spark, f"{base}/state")
    late = sum(int(s.numRowsDroppedByWatermark) for p in query.recentProgress for s in p.stateOperators)
    return spark.read.schema(out.schema).parquet(f"{base}/rows"), late
