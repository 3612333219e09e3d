"""Holiday lists and task specifications from files, reports to files."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from grainmine.operators.mine import Report, stage_report
from grainmine.plans.skeleton import MiningTask

TASK_SCHEMA = "name string, root_type string, min_conf string, slots array<string>, arcs array<struct<from:string,to:string,bounds:array<struct<lo:int,hi:int,gran:string>>>>, allowed map<string,array<string>>"


def read_holidays(spark: SparkSession, path: str) -> list[str]:
    """Month-days (MM-DD) of a CSV with a ``day`` column; other rows are left out.  A calendar input, so it is small by nature."""
    rows = spark.read.option("header", True).csv(path).select(F.trim("day").alias("day")).where(F.col("day").rlike(r"^\d\d-\d\d$"))
    return [r["day"] for r in rows.distinct().orderBy("day").collect()]


def read_tasks(spark: SparkSession, path: str) -> dict[str, MiningTask]:
    """Named tasks of a JSON-lines file."""
    out = {}
    for r in spark.read.schema(TASK_SCHEMA).json(path).collect():
        arcs = [{"from": a["from"], "to": a["to"], "bounds": [[b["lo"], b["hi"], b["gran"]] for b in a["bounds"]]} for a in r["arcs"]]
        out[r["name"]] = MiningTask.from_json(json.dumps({"skeleton": {"slots": r["slots"], "arcs": arcs}, "root_type": r["root_type"], "min_conf": r["min_conf"], "allowed": {k: list(v) for k, v in (r["allowed"] or {}).items()}}))
    return out


def write_report(spark: SparkSession, report: Report, path: str) -> None:
    """The stages of a run as JSON lines."""
    stage_report(report, spark).write.mode("overwrite").json(path)


def write_solutions(found: DataFrame, path: str) -> None:
    found.write.mode("overwrite").parquet(path)
