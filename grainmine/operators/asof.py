"""As-of joins by a union and one window: every row learns the last (or next) row of the other side in its sequence.

The window is partitioned by sequence and time bucket; each bucket's edge value is carried in from a small table of bucket
summaries, so one long sequence does not go through one task.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from grainmine.operators.match import bucket_of

DAY = 86_400


def next_after(anchors: DataFrame, events: DataFrame, width: int = DAY) -> DataFrame:
    """anchor, next_id and next_ts: the first event of the same sequence strictly after each anchor, NULL where there is none.

    Of simultaneous first events the least id is taken.
    """
    a = anchors.select("seq_id", F.col("event_id").alias("anchor"), "ts")
    e = events.select("seq_id", F.col("event_id").alias("e_id"), "ts")
    both = a.select("seq_id", "ts", "anchor", F.lit(None).cast("bigint").alias("e_id")).unionByName(e.select("seq_id", "ts", F.lit(None).cast("bigint").alias("anchor"), "e_id"))
    both = both.withColumn("bucket", bucket_of(F.col("ts"), width))
    own = F.when(F.col("e_id").isNotNull(), F.struct("ts", "e_id"))
    # strictly later: only rows with a greater instant count, so the frame is by instant
    later = Window.partitionBy("seq_id", "bucket").orderBy(F.expr("unix_date(to_date(ts)) * 86400000000L + extract(hour from ts) * 3600000000L + extract(minute from ts) * 60000000L + cast(extract(second from ts) * 1000000 as bigint)")).rangeBetween(1, Window.unboundedFollowing)
    inside = both.withColumn("near", F.min(own).over(later)).where("anchor is not null")
    # least event of each bucket, then of the buckets after it: one row a sequence and bucket
    firsts = both.where("e_id is not null").groupBy("seq_id", "bucket").agg(F.min(F.struct("ts", "e_id")).alias("first"))
    needed = both.select("seq_id", "bucket").distinct().join(firsts, ["seq_id", "bucket"], "left")
    after = Window.partitionBy("seq_id").orderBy("bucket").rowsBetween(1, Window.unboundedFollowing)
    beyond = needed.select("seq_id", "bucket", F.first("first", ignorenulls=True).over(after).alias("beyond"))
    joined = inside.join(beyond, ["seq_id", "bucket"], "left").withColumn("found", F.coalesce("near", "beyond"))
    return joined.select("anchor", F.col("found.e_id").alias("next_id"), F.col("found.ts").alias("next_ts"))
