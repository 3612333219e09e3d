"""Connected components of a link table: least label of the neighbours, then pointer jumping, each round written to the shared folder."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from grainmine.llm.common import discard, materialise


def connected_components(links: DataFrame) -> DataFrame:
    """(a, b) -> (node, label): the least node of each component; nodes without a link are not listed."""
    both = materialise(links.select("a", "b").union(links.select(F.col("b").alias("a"), F.col("a").alias("b"))).where("a <> b").distinct())
    labels = materialise(both.groupBy(F.col("a").alias("node")).agg(F.min("b").alias("least")).select("node", F.least("node", "least").alias("label"), F.lit(True).alias("moved")))
    while not labels.where("moved").isEmpty():
        heard = both.join(labels.select(F.col("node").alias("b"), "label"), "b").groupBy(F.col("a").alias("node")).agg(F.min("label").alias("heard"))
        near = labels.select("node", F.col("label").alias("before")).join(heard, "node").withColumn("label", F.least("before", "heard"))
        target = near.select(F.col("node").alias("label"), F.col("label").alias("jumped"))
        last, labels = labels, materialise(near.join(target, "label").select("node", F.least("label", "jumped").alias("label"), (F.least("label", "jumped") < F.col("before")).alias("moved")))
        discard(last)
    discard(both)
    return labels.select("node", "label")
