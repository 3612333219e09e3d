"""Quality classifier by compression: zstandard dictionaries of good and bad text, size difference, calibrated score.

A text is cut into segments; each is compressed once with either dictionary.  The normalised difference of the
sums, the smaller sum against the bytes (repetition) and the length enter a logistic calibration.  The fit takes
at most ``FIT_ROWS`` labelled rows of each class: dictionaries learn from ``FIT_SEGMENTS`` segments spread over each
whole text, the calibration from the features of whole texts, just as scores do.

Defined results: a null text counts as empty; empty texts get the score of zero difference; without labels of
both classes every score is the share of good labels (0.5 without labels); an id of several labels counts once, with
the lower; an id of several texts is learnt from its least one, and each of its rows is scored; a null id is scored and
never learnt from; texts are scored whole at any length; extra columns are not read; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from grainmine.llm.common import map_batches, materialise

SEGMENT = 400
LEVEL = 1
DICTIONARY = 32768
FIT_ROWS = 3000
FIT_SEGMENTS = 8
THRESHOLD = 0.7
#: The pipeline rejects only below this.
REJECT_BELOW = 0.5


@dataclass(frozen=True)
class Model:
    good: bytes
    bad: bytes
    raw: bool
    weights: tuple[float, ...]
    constant: float | None = None


def held_out(doc_id: Column) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 4 == 2, F.lit(False))


def compressor(content: bytes, raw: bool) -> zstandard.ZstdCompressor:
    kind = zstandard.DICT_TYPE_RAWCONTENT if raw else zstandard.DICT_TYPE_FULLDICT
    table = zstandard.ZstdCompressionDict(content, dict_type=kind)
    table.precompute_compress(level=LEVEL)
    return zstandard.ZstdCompressor(level=LEVEL, dict_data=table, write_checksum=False, write_content_size=False, write_dict_id=False)


def features(raw: bytes, good: zstandard.ZstdCompressor, bad: zstandard.ZstdCompressor) -> tuple[float, float, float]:
    if not raw:
        return 0.0, 1.0, 0.0
    a = b = 0
    for i in range(0, len(raw), SEGMENT):
        piece = raw[i : i + SEGMENT]
        a += len(good.compress(piece)) - 6
        b += len(bad.compress(piece)) - 6
    return (b - a) / max(a, b, 1), min(a, b) / len(raw), float(np.log1p(len(raw)))


def spread(raw: bytes) -> bytes:
    """At most FIT_SEGMENTS segments, evenly from the first to the last."""
    n = -(-len(raw) // SEGMENT)
    if n <= FIT_SEGMENTS:
        return raw
    return b"".join(raw[i * SEGMENT : (i + 1) * SEGMENT] for i in (k * (n - 1) // (FIT_SEGMENTS - 1) for k in range(FIT_SEGMENTS)))


def train(samples: list[bytes]) -> bytes | None:
    pieces = [s[i : i + SEGMENT] for s in samples for i in range(0, len(s), SEGMENT)]
    try:
        return zstandard.train_dictionary(DICTIONARY, pieces).as_bytes()
    except zstandard.ZstdError:  # too few samples
        return None


def logistic(x: np.ndarray, y: np.ndarray, weight: np.ndarray) -> tuple[float, ...]:
    """Newton steps on the standardised columns, folded back onto the raw ones."""
    mean, scale = x.mean(0), np.maximum(x.std(0), 1e-9)
    a = np.c_[np.ones(len(x)), (x - mean) / scale]
    w = np.zeros(a.shape[1])
    ridge = np.diag([0.0] + [1.0] * x.shape[1])
    for _ in range(40):
        p = 1 / (1 + np.exp(-np.clip(a @ w, -30, 30)))
        step = np.linalg.solve((a * (weight * p * (1 - p))[:, None]).T @ a + ridge + 1e-6 * np.eye(len(w)), a.T @ (weight * (y - p)) - ridge @ w)
        w = w + step
        if np.abs(step).max() < 1e-8:
            break
    slopes = w[1:] / scale
    return (float(w[0] - slopes @ mean), *map(float, slopes))


def fit(docs: DataFrame, labels: DataFrame, fit_rows: int = FIT_ROWS) -> Model:
    """Learn from labelled rows outside the held-out fold; the sample is the first by a hash of the id in each class."""
    known = labels.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col("quality").cast("int").alias("quality")).where(F.col("doc_id").isNotNull() & F.col("quality").isin(0, 1) & ~held_out(F.col("doc_id"))).groupBy("doc_id").agg(F.min("quality").alias("quality"))
    totals = {r["quality"]: r["n"] for r in known.groupBy("quality").agg(F.count("*").alias("n")).collect()}
    order = F.md5(F.col("doc_id").cast("string"))
    # two bounded top-n reads, so that no class goes through one window
    sample = known.where("quality = 0").orderBy(order).limit(fit_rows).unionAll(known.where("quality = 1").orderBy(order).limit(fit_rows))
    taken = materialise(
        docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.coalesce("text", F.lit("")).cast("binary").alias("text"))
        .join(F.broadcast(sample), "doc_id")  # at most 2 * fit_rows rows
        .groupBy("doc_id", "quality")
        .agg(F.min("text").alias("text"))
    )
    # whole texts stay with the executors: segments and features alone reach the driver
    segments = map_batches(taken.select("doc_id", "quality", "text"), "doc_id bigint, quality int, text binary", lambda: lambda b: {"doc_id": b.column(0), "quality": b.column(1), "text": [spread(v.as_py()) for v in b.column(2)]})
    rows = sorted(segments.collect(), key=lambda r: hashlib.md5(str(r["doc_id"]).encode()).hexdigest())
    sets = {q: [(r["doc_id"], bytes(r["text"])) for r in rows if r["quality"] == q] for q in (0, 1)}
    if min(map(len, sets.values())) < 4:
        total = sum(totals.values())
        return Model(b"", b"", True, (), totals.get(1, 0) / total if total else 0.5)
    half = {q: [t for _, t in s[::2]] for q, s in sets.items()}
    good, bad = train(half[1]), train(half[0])
    raw = good is None or bad is None
    if raw:
        good, bad = (b"".join(half[q])[-DICTIONARY:] for q in (1, 0))
    asked = {d for s in sets.values() for d, _ in s[1::2]}

    def make():
        tools = compressor(good, raw), compressor(bad, raw)

        def kernel(batch: pa.RecordBatch) -> dict:
            found = [(d, features(t.as_py(), *tools)) for d, t in zip(batch.column(0).to_pylist(), batch.column(1), strict=True) if d in asked]
            return {"doc_id": [d for d, _ in found], "x": [list(v) for _, v in found]}

        return kernel

    whole = {r["doc_id"]: r["x"] for r in map_batches(taken.select("doc_id", "text"), "doc_id bigint, x array<double>", make).collect()}
    x, y, weight = [], [], []
    for q, texts in sets.items():
        rest = texts[1::2]
        x += [whole[d] for d, _ in rest]
        y += [q] * len(rest)
        weight += [totals[q] / sum(totals.values()) * len(rows) / 2 / max(len(rest), 1)] * len(rest)
    return Model(good, bad, raw, logistic(np.array(x), np.array(y, float), np.array(weight)))


def score_quality(df: DataFrame, model: Model) -> DataFrame:
    """Every row's doc_id and score; only the text enters the score."""

    def make():
        if model.constant is not None:
            return lambda batch: {"doc_id": batch.column(0), "score": [model.constant] * batch.num_rows}
        tools = compressor(model.good, model.raw), compressor(model.bad, model.raw)
        w = np.array(model.weights)

        def kernel(batch: pa.RecordBatch) -> dict:
            x = np.array([features(v.as_py() or b"", *tools) for v in batch.column(1)]).reshape(-1, 3)
            return {"doc_id": batch.column(0), "score": 1 / (1 + np.exp(-np.clip(w[0] + x @ w[1:], -30, 30)))}

        return kernel

    rows = df.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col("text").cast("binary").alias("text"))
    return map_batches(rows, "doc_id bigint, score double", make)


def keep_good(df: DataFrame, model: Model, below: float = REJECT_BELOW) -> DataFrame:
    """The rows of ``df`` whose score reaches ``below``, with all their columns; one pass, no join."""
    fields = df.schema.names

    def run(batches):
        if model.constant is not None:
            yield from batches
            return
        tools = compressor(model.good, model.raw), compressor(model.bad, model.raw)
        w = np.array(model.weights)
        for batch in batches:
            texts = batch.column(fields.index("text"))
            x = np.array([features((v.as_py() or "").encode(), *tools) for v in texts]).reshape(-1, 3)
            score = 1 / (1 + np.exp(-np.clip(w[0] + x @ w[1:], -30, 30)))
            yield batch.filter(pa.array(score >= below))

    return df.mapInArrow(run, df.schema)
