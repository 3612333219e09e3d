"""Mixing sources to target weights by weighted fair queueing, in DataFrame functions only.

Every document gets a shuffled place in its source's queue (md5 of its id and text); its virtual finish time is the
source's cumulative words divided by the source's target, once for each epoch of the source.  The mix is the
global order by virtual finish time, cut at the total budget: targets sum to the budget, so the cut falls at
virtual time 1, where the document in service of each queue is cut at a word.

Cumulative words come from prefix sums on three levels (two levels of hash buckets, then the bucket's rows), so
that a source with a third of all rows is spread over 65,536 groups.

Defined results: null or empty texts have size 0 and take 0 words; a null source is a source of its own, last
in order; a source without words has target 0; repeated rows queue one after another and are counted before they
travel; an empty table gives no rows; clashing names of extra columns are not touched, as the work
is done under names of its own.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from grainmine.llm.common import materialise

WORD = r"[^\x20\x09-\x0D]+"
WEIGHTS = (5, 2, 1)
SHARE = 1.5
MAX_REPEATS = 2
#: Up to this many sources their table is broadcast (about 100 bytes a row); beyond it the join shuffles.
BROADCAST_SOURCES = 50_000
_LEVEL = 256


def n_words(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("bigint")


def source_targets(sizes: DataFrame, weights=WEIGHTS, share: float = SHARE, max_repeats: float = MAX_REPEATS) -> DataFrame:
    """(mx_source, source_size) -> target: water filling in closed form.

    Sources are ranked by capacity over weight.  With the first k of them full, the level of the others is
    (budget - their capacity) / (weight of the others); the first k whose level stays within the next ratio holds.
    """
    everything = Window.partitionBy(F.lit(0))  # one row a source
    rank = F.row_number().over(everything.orderBy("mx_source")) - 1
    weight = F.element_at(F.array(*(F.lit(float(w)) for w in weights)), (rank % len(weights) + 1).cast("int"))
    s = sizes.withColumn("mx_weight", weight).withColumn("mx_cap", F.col("source_size") * F.lit(float(max_repeats)))
    s = s.withColumn("mx_ratio", F.col("mx_cap") / F.col("mx_weight"))
    before = everything.orderBy("mx_ratio", "mx_source").rowsBetween(Window.unboundedPreceding, -1)
    budget = F.sum("source_size").over(everything) * F.lit(float(share))
    full = F.coalesce(F.sum("mx_cap").over(before), F.lit(0.0))
    still_open = F.sum("mx_weight").over(everything) - F.coalesce(F.sum("mx_weight").over(before), F.lit(0.0))
    s = s.withColumn("mx_level", (budget - full) / still_open)
    # levels rise up to the first that holds and fall after it
    level = F.max(F.when(F.col("mx_level") <= F.col("mx_ratio"), F.col("mx_level"))).over(everything)
    s = s.withColumn("mx_final", level)
    return s.select("mx_source", "source_size", F.least("mx_cap", F.coalesce(F.col("mx_final") * F.col("mx_weight"), "mx_cap")).alias("target"))


def _keyed(df: DataFrame, id_col: str, source_col: str, text_col: str) -> DataFrame:
    """``df`` beside mx_source (a null source sorts last under the key 1) and mx_order, the shuffled place: md5 of id and text."""
    source = F.col(f"`{source_col}`").cast("string")
    text = F.coalesce(F.col(f"`{text_col}`").cast("string"), F.lit(""))
    order = F.md5(F.concat(F.coalesce(F.col(f"`{id_col}`").cast("string"), F.lit("null")), F.lit("|"), F.md5(text)))
    return df.withColumn("mx_source", F.when(source.isNull(), F.lit("1")).otherwise(F.concat(F.lit("0"), source))).withColumn("mx_order", order)


def _entries(df: DataFrame, id_col: str, source_col: str, text_col: str) -> DataFrame:
    """One row for each different document: doc_id, mx_source, mx_order, size, mx_rows (equal rows of the table), buckets.

    Texts are read and counted once; all that follows works on this written table.
    """
    docs = _keyed(df, id_col, source_col, text_col).select(F.col(f"`{id_col}`").alias("doc_id"), "mx_source", "mx_order", n_words(F.col(f"`{text_col}`")).alias("size"))
    docs = materialise(docs.groupBy("doc_id", "mx_source", "mx_order", "size").agg(F.count("*").alias("mx_rows")))
    place = F.conv(F.substring("mx_order", 1, 4), 16, 10).cast("int")
    return docs.withColumn("mx_b1", F.floor(place / _LEVEL).cast("int")).withColumn("mx_b2", (place % _LEVEL).cast("int"))


def _queue(docs: DataFrame, weights, share: float, max_repeats: int) -> DataFrame:
    """Entries once for each of their rows (mx_copy from 1), with source_size, target, taken and virtual_finish."""
    fine = docs.groupBy("mx_source", "mx_b1", "mx_b2").agg(F.sum(F.col("size") * F.col("mx_rows")).alias("mx_sum"))
    coarse = fine.groupBy("mx_source", "mx_b1").agg(F.sum("mx_sum").alias("mx_sum"))
    targets = source_targets(coarse.groupBy("mx_source").agg(F.sum("mx_sum").alias("source_size")), weights, share, max_repeats)
    # at most 256 rows a source and 256 rows a coarse bucket, whatever the size of the source
    earlier = lambda keys, order: F.coalesce(F.sum("mx_sum").over(Window.partitionBy(*keys).orderBy(order).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    coarse = coarse.withColumn("mx_base1", earlier(["mx_source"], "mx_b1")).drop("mx_sum")
    fine = fine.withColumn("mx_base2", earlier(["mx_source", "mx_b1"], "mx_b2")).drop("mx_sum")
    small = targets.limit(BROADCAST_SOURCES + 1).count() <= BROADCAST_SOURCES
    base = coarse.join(F.broadcast(targets) if small else targets, "mx_source")
    base = fine.join(base, ["mx_source", "mx_b1"])
    rows = docs.join(base, ["mx_source", "mx_b1", "mx_b2"])
    inside = Window.partitionBy("mx_source", "mx_b1", "mx_b2").orderBy("mx_order", "doc_id", "size").rowsBetween(Window.unboundedPreceding, -1)
    rows = rows.withColumn("mx_start", F.col("mx_base1") + F.col("mx_base2") + F.coalesce(F.sum(F.col("size") * F.col("mx_rows")).over(inside), F.lit(0)))
    # equal rows queue one after another; they travel as one until here
    rows = rows.withColumn("mx_copy", F.explode(F.sequence(F.lit(1).cast("bigint"), "mx_rows"))).withColumn("mx_start", F.col("mx_start") + F.col("size") * (F.col("mx_copy") - 1))
    goal = F.round("target").cast("bigint")
    taken = F.lit(0)
    for epoch in range(int(max_repeats)):
        start = F.col("mx_start") + F.col("source_size") * epoch
        taken = taken + F.least(F.greatest(goal - start, F.lit(0)), F.col("size"))
    finish = F.when(F.col("target") > 0, (F.col("mx_start") + F.col("size")) / F.col("target"))
    return rows.withColumn("taken", taken.cast("bigint")).withColumn("virtual_finish", finish)


def mix_sources(df: DataFrame, id_col: str = "doc_id", source_col: str = "source", text_col: str = "text", weights=WEIGHTS, share: float = SHARE, max_repeats: int = MAX_REPEATS) -> DataFrame:
    """Per document: doc_id, size, source_size, target, taken and virtual_finish (first epoch), in mix order."""
    queue = _queue(_entries(df, id_col, source_col, text_col), weights, share, max_repeats)
    return queue.select("doc_id", "size", "source_size", "target", "taken", "virtual_finish").orderBy("virtual_finish", "doc_id", "size")


def apply_mix(df: DataFrame, weights=WEIGHTS, share: float = 0.9, max_repeats: int = 1) -> DataFrame:
    """The documents that the mix takes, with the columns of ``df``: whole ones, as often as their words were taken, to the nearest whole number.

    The queue is settled without texts; of equal documents, as many rows as it takes come along.
    """
    queue = _queue(_entries(df, "doc_id", "source", "text"), weights, share, max_repeats)
    times = F.when(F.col("size") > 0, F.round(F.col("taken") / F.col("size"))).otherwise(0).cast("int")
    wanted = materialise(queue.where(times > 0).groupBy("mx_source", "mx_order").agg(F.array_sort(F.collect_list(F.struct("mx_copy", times.alias("mx_times")))).alias("mx_wanted")))
    rows = _keyed(df, "doc_id", "source", "text").join(wanted, ["mx_source", "mx_order"])
    # the join has dealt by the same keys
    copy = F.row_number().over(Window.partitionBy("mx_source", "mx_order").orderBy(F.lit(0)))
    times = F.try_element_at(F.transform("mx_wanted", lambda w: w["mx_times"]), F.col("mx_copy"))
    kept = rows.withColumn("mx_copy", copy).withColumn("mx_times", times).where("mx_times > 0")
    return kept.withColumn("mx_again", F.explode(F.sequence(F.lit(1), "mx_times"))).select(*(F.col(f"`{c}`") for c in df.columns))


def oracle(weights=WEIGHTS, share: float = SHARE, max_repeats: int = MAX_REPEATS) -> str:
    """The same mix in SQL with plain running sums, for the check against the other engine."""
    listed = ", ".join(f"{float(w)}" for w in weights)
    takes = " + ".join(f"least(greatest(CAST(round(target) AS BIGINT) - (begins + {e} * source_size), 0), size)" for e in range(max_repeats))
    return f"""
WITH sized AS (
  SELECT doc_id, source, md5(coalesce(CAST(doc_id AS VARCHAR), 'null') || '|' || md5(coalesce(text, ''))) AS place, CAST(len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS BIGINT) AS size FROM documents),
sources AS (
  SELECT CASE WHEN source IS NULL THEN '1' ELSE '0' || source END AS src, CAST(sum(size) AS BIGINT) AS source_size FROM sized GROUP BY 1),
weighed AS (
  SELECT *, list_extract([{listed}]::DOUBLE[], 1 + (row_number() OVER (ORDER BY src) - 1) % {len(weights)}) AS w, source_size * {float(max_repeats)}::DOUBLE AS cap FROM sources),
levels AS (
  SELECT *, cap / w AS ratio,
    (sum(source_size) OVER () * {float(share)}::DOUBLE - coalesce(sum(cap) OVER before, 0)) / (sum(w) OVER () - coalesce(sum(w) OVER before, 0)) AS level
  FROM weighed WINDOW before AS (ORDER BY cap / w, src ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
targets AS (
  SELECT src, source_size, least(cap, coalesce((SELECT max(level) FROM levels WHERE level <= ratio) * w, cap)) AS target FROM levels),
queued AS (
  SELECT doc_id, size, source_size, target,
    coalesce(sum(size) OVER (PARTITION BY src ORDER BY place, doc_id, size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS begins
  FROM sized JOIN targets ON src = CASE WHEN source IS NULL THEN '1' ELSE '0' || source END)
SELECT doc_id, size, source_size, target, CAST({takes} AS BIGINT) AS taken,
  CASE WHEN target > 0 THEN CAST(begins + size AS DOUBLE) / target END AS virtual_finish
FROM queued"""
