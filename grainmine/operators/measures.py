"""Measures over runs: fits of time and of candidates, extrapolations, accuracy against the brute force."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def linear_fit(points: DataFrame, x: str, y: str) -> DataFrame:
    """slope, intercept and r2 of y over x."""
    return points.agg(F.regr_slope(y, x).alias("slope"), F.regr_intercept(y, x).alias("intercept"), F.regr_r2(y, x).alias("r2"))


def polynomial_fit(points: list[tuple[float, float]], degree: int = 2) -> list[float]:
    """Coefficients, highest first, of a least-squares polynomial over a few collected points."""
    x, y = zip(*points, strict=True)
    return [float(c) for c in np.polyfit(x, y, min(degree, len(points) - 1))]


def extrapolated_seconds(candidates: int, per_second: float) -> float:
    return candidates / per_second if per_second else float("inf")


def accuracy(found: DataFrame, truth: DataFrame, slots: list[str]) -> DataFrame:
    """precision and recall of a set of typings; both are 1 for an exact search."""
    a, b = found.select(*slots).distinct(), truth.select(*slots).distinct()
    both = a.intersect(b).count()
    n, m = a.count(), b.count()
    return found.sparkSession.createDataFrame([(n, m, both, both / n if n else 1.0, both / m if m else 1.0)], "found bigint, true bigint, both bigint, precision double, recall double")


def rounds_by_size(spark: SparkSession, rows: list[tuple[int, int, bool]]) -> DataFrame:
    """Mean propagation rounds (with and without the last, idle one) of random skeletons, up to 6 slots and in all."""
    df = spark.createDataFrame(rows, "n_slots int, rounds int, inconsistent boolean")
    kind = F.when(F.col("n_slots") <= 6, "up to 6").otherwise("7 to 20")
    return df.rollup(kind.alias("size")).agg(F.count("*").alias("n"), F.avg("rounds").alias("rounds"), F.avg(F.col("rounds") - 1).alias("active_rounds"), F.sum(F.col("inconsistent").cast("int")).alias("inconsistent"))
