"""Approximate nearest neighbours by a hash-prefix forest.

Each tree gives every vector a long string of sign bits (random hyperplanes around the corpus mean) and keeps the
vectors in the order of their strings, in cells of one leading prefix.  A query descends to a prefix so long that all
trees together hold some ``START`` vectors under it, if they were evenly spread, and meets those that share it in any
tree: a run of the sorted strings.  Then it ascends in all trees at once, by up to ``STEP`` bits a round, until the
expected recall is reached: the mean, over the neighbours held, of the probability that some tree would show a vector as
near as that one under a prefix of this length, by the angle around the mean, which is what the bits see.  Every query
has its own prefix length.  Prefix 0 (all vectors) is only reached where no longer one gives k neighbours or the recall.

Equal vectors are one entry with their k + 1 smallest ids: a query returns no more than k of equal score, smallest
ids first, and leaves itself out.  A cell of more than ``BLOCK`` vectors is split into blocks by hash, each sorted by
itself; its queries go to each block.  Small cells of a tree share a shard: one sorted array holds them all.

Defined results: vectors that are null, of length zero, of another dimension than the most frequent one, or that
hold null or non-finite components take no part; fewer than k candidates are all returned; ties go to the
smaller id; an empty table gives no rows; rows of one id and different vectors give one answer together, and a row's own
id is never its neighbour; extra columns are ignored.
"""

from __future__ import annotations

from math import ceil, log2

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from grainmine.llm.common import map_batches, materialise

TREES = 32
BITS = 48
#: Vectors that all trees together hold under a query's first prefix, were they evenly spread.
START = 4096
#: Bits that one round ascends at most; cells are cut at multiples of it.
STEP = 4
RECALL = 0.9
#: Rows of one block of a cell, and of one shard of small cells.
BLOCK = 10_000
SEED = 7


def usable(vector: Column) -> Column:
    finite = F.forall(vector, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf"))))
    return vector.isNotNull() & (F.size(vector) > 0) & F.coalesce(finite, F.lit(False)) & F.coalesce(F.exists(vector, lambda x: x != 0), F.lit(False))


def corpus_mean(vectors: DataFrame, dims: int) -> np.ndarray:
    """The mean unit vector, component by component in one aggregate."""

    def run(batches):
        total, n = np.zeros(dims), 0
        for batch in batches:
            x = matrix(batch.column(0), dims)
            total += (x / np.linalg.norm(x, axis=1, keepdims=True)).sum(0)
            n += len(x)
        yield pa.RecordBatch.from_pydict({"place": np.arange(dims + 1), "value": np.r_[total, n]})

    parts = vectors.select("vector").mapInArrow(run, "place bigint, value double").groupBy("place").agg(F.sum("value").alias("value"))
    values = {r["place"]: r["value"] for r in parts.collect()}  # one row a dimension
    return np.array([values.get(i, 0.0) for i in range(dims)]) / max(values.get(dims, 0.0), 1.0)


def matrix(column: pa.Array, dims: int) -> np.ndarray:
    return np.asarray(column.flatten(), np.float64).reshape(-1, dims)


def labels(x: np.ndarray, mean: np.ndarray, trees: int) -> np.ndarray:
    """(rows, trees) strings of BITS sign bits, first bit highest."""
    planes = np.random.default_rng(SEED).standard_normal((x.shape[1], trees * BITS))
    unit = x / np.linalg.norm(x, axis=1, keepdims=True)
    bits = ((unit - mean) @ planes > 0).reshape(len(x), trees, BITS)
    return bits @ (1 << np.arange(BITS - 1, -1, -1, dtype=np.int64))


def search(df: DataFrame, is_query: Column, k: int = 5, id_col: str = "vec_id", vector_col: str = "embedding", trees: int = TREES, start: int = START, recall: float = RECALL, block: int = BLOCK) -> DataFrame:
    """query_id, rank, vec_id, score, prefix_bits: the k nearest by cosine, in double precision, of every row that ``is_query``."""
    # single precision travels as it is; every product is taken in double
    kind = "array<float>" if dict(df.dtypes)[vector_col] == "array<float>" else "array<double>"
    rows = df.select(F.col(id_col).cast("bigint").alias("vec_id"), F.col(vector_col).cast(kind).alias("vector"), F.coalesce(is_query, F.lit(False)).alias("asks")).where(F.col("vec_id").isNotNull() & usable(F.col("vector")))
    spark = df.sparkSession
    size = rows.groupBy(F.size("vector").alias("dims")).count().orderBy(F.desc("count"), "dims").first()
    result = "query_id bigint, rank int, vec_id bigint, score double, prefix_bits int"
    if size is None:
        return spark.createDataFrame([], result)
    dims = size["dims"]
    rows = rows.where(F.size("vector") == dims)
    first = Window.partitionBy("vector").orderBy("vec_id")  # every task keeps k + 1 rows a vector before the shuffle
    few = rows.select("vec_id", "vector").distinct().withColumn("place", F.row_number().over(first)).where(F.col("place") <= k + 1)
    distinct = few.groupBy("vector").agg(F.min("vec_id").alias("name"), F.array_sort(F.collect_list("vec_id")).alias("ids"))
    # an id may stand for several vectors, so an entry is told by both
    distinct = distinct.select(F.xxhash64("name", "vector").alias("entry"), "vector", "ids")
    mean = corpus_mean(rows, dims)

    def make():
        def kernel(batch: pa.RecordBatch) -> dict:
            own = labels(matrix(batch.column("vector"), dims), mean, trees)
            return {n: batch.column(n) for n in ("entry", "vector", "ids")} | {"labels": list(own)}

        return kernel

    index = materialise(map_batches(distinct, f"entry bigint, vector {kind}, ids array<bigint>, labels array<bigint>", make))
    asked = materialise(rows.where("asks").select(F.col("vec_id").alias("query_id"), "vector").join(index.select("entry", "vector"), "vector").select("query_id", "entry").distinct())
    deepest = min(BITS, max(0, ceil(log2(max(1.0, trees * index.count() / start)))))
    pending, finished = asked.select("entry", F.lit(deepest).alias("depth")).distinct(), None
    while True:
        found = materialise(visit(index, pending, dims, k, trees, block, recall, mean))
        done = found.where("next >= depth")
        finished = done if finished is None else finished.unionByName(done)
        pending = found.where("next < depth").select("entry", F.col("next").alias("depth"))
        if pending.isEmpty():
            break
    # an entry's answers hold k + 1 ids, so that one of them may be the query itself
    answers = asked.join(finished, "entry").select("query_id", "depth", F.explode("near").alias("n")).where("n.vec_id <> query_id")
    best = Window.partitionBy("query_id").orderBy(F.desc("n.score"), "n.vec_id")
    # vectors of one id answer together; a neighbour of several of them counts once, at its best
    answers = answers.groupBy("query_id", F.col("n.vec_id").alias("vec_id")).agg(F.max_by(F.struct("n", "depth"), "n.score").alias("m")).select("query_id", "m.n", "m.depth")
    ranked = answers.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k)
    return ranked.select("query_id", "rank", F.col("n.vec_id").alias("vec_id"), F.col("n.score").alias("score"), F.col("depth").alias("prefix_bits"))


def expected_recall(near: Column, depth: Column, trees: int) -> Column:
    """Mean probability that vectors like those held share a prefix of this length with the query in some tree."""
    shown = lambda n: 1 - F.pow(1 - F.pow(n["same"], depth.cast("double")), F.lit(float(trees)))
    return F.aggregate(near, F.lit(0.0), lambda total, n: total + shown(n)) / F.size(near)


def visit(index: DataFrame, pending: DataFrame, dims: int, k: int, trees: int, block: int, recall: float, mean: np.ndarray) -> DataFrame:
    """entry, depth, near (k + 1 best, best first), next: the pending queries against all that share their prefix of ``depth`` bits in some tree.

    ``next`` is the depth that the answer asks for: at least ``depth`` when the query is done.
    """
    levels = [r["level"] for r in pending.select((F.col("depth") - F.col("depth") % STEP).alias("level")).distinct().collect()]  # at most BITS / STEP
    places = index.select("entry", F.posexplode("labels").alias("tree", "label"))
    cell = ["tree", "level", "prefix"]
    asked = places.join(pending, "entry").withColumn("level", F.col("depth") - F.col("depth") % STEP).withColumn("prefix", F.expr(f"shiftright(label, {BITS} - level)"))
    if 0 in levels:  # one tree shows everything
        asked = asked.where("depth > 0 or tree = 0")
    offered = places.withColumn("level", F.explode(F.array(*map(F.lit, levels)))).withColumn("prefix", F.expr(f"shiftright(label, {BITS} - level)"))
    members = offered.join(asked.select(*cell).distinct(), cell, "left_semi")
    # cells meet without vectors; an entry takes its vector along to all its cells at once
    sizes = materialise(members.groupBy(*cell).agg(F.count("*").alias("n")))
    shards = {r["level"]: -(-r["n"] // (trees * block)) for r in sizes.groupBy("level").agg(F.sum("n").alias("n")).collect()}  # one row a level
    of_level = F.element_at(F.create_map(*(F.lit(x) for pair in shards.items() for x in pair)), F.col("level"))
    sizes = sizes.select(*cell, F.ceil(F.col("n") / block).cast("int").alias("blocks"), of_level.cast("int").alias("shards"))
    shard = F.pmod(F.xxhash64("prefix", "block"), F.col("shards")).cast("int")
    members = members.join(sizes, cell).withColumn("block", F.pmod(F.xxhash64("entry"), F.col("blocks")).cast("int")).withColumn("shard", shard)
    members = members.groupBy("entry").agg(F.collect_list(F.struct("tree", "level", "shard", "label")).alias("cells")).join(index.select("entry", "vector", "ids"), "entry")
    members = members.select("vector", "ids", F.explode("cells").alias("c")).select("c.*", "vector", "ids")
    queries = asked.join(sizes, cell).withColumn("block", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))).withColumn("shard", shard)
    queries = queries.select("tree", "level", "shard", "label", "depth", "entry").distinct().join(index.select("entry", "vector"), "entry")

    def same_side(score: float, a: np.ndarray, b: np.ndarray) -> float:
        """Share of hyperplanes around the corpus mean that do not part two unit vectors, from their plain cosine."""
        am, bm, mm = float(np.dot(a, mean)), float(np.dot(b, mean)), float(np.dot(mean, mean))
        long = max(1 - 2 * am + mm, 0.0) * max(1 - 2 * bm + mm, 0.0)
        cosine = (score - am - bm + mm) / long**0.5 if long > 1e-18 else 0.0
        return 1 - float(np.arccos(min(1.0, max(-1.0, cosine)))) / np.pi

    def kernel(key: tuple, asked: pa.Table, held: pa.Table) -> pa.Table:
        out: dict = {n: [] for n in ("entry", "depth", "vec_id", "score", "same")}
        if asked.num_rows and held.num_rows:
            asked, held = asked.combine_chunks(), held.combine_chunks()
            order = np.argsort(held.column("label").to_numpy(), kind="stable")
            strings = held.column("label").to_numpy()[order]
            x = matrix(held.column("vector").chunk(0), dims)[order]
            q = matrix(asked.column("vector").chunk(0), dims)
            ids = held.column("ids")
            long_q, long_x = np.linalg.norm(q, axis=1), np.linalg.norm(x, axis=1)
            own, depth = asked.column("label").to_numpy(), asked.column("depth").to_numpy().astype(np.int64)
            prefix = own >> (BITS - depth)
            begin = np.searchsorted(strings, prefix << (BITS - depth))
            end = np.searchsorted(strings, (prefix + 1) << (BITS - depth))
            for r, name in enumerate(asked.column("entry").to_pylist()):
                a, b = begin[r], end[r]
                if a == b:
                    continue
                scores = x[a:b] @ q[r] / (long_q[r] * long_x[a:b])
                few = min(k + 1, b - a)
                floor = -np.partition(-scores, few - 1)[few - 1]
                at = a + np.flatnonzero(scores >= floor - 1e-12)  # ties at the edge stay
                exact = [(float(np.dot(q[r], x[i]) / (long_q[r] * long_x[i])), i) for i in at.tolist()]
                unit = q[r] / long_q[r]
                for s, v, i in sorted((-s, v, i) for s, i in exact for v in ids[int(order[i])].as_py())[: k + 1]:
                    for column, value in zip(out.values(), (name, int(depth[r]), v, -s, same_side(-s, unit, x[i] / long_x[i])), strict=True):
                        column.append(value)
        return pa.table({n: pa.array(v, pa.int64() if n in ("entry", "vec_id") else pa.int32() if n == "depth" else pa.float64()) for n, v in out.items()})

    keys = ["tree", "level", "shard"]
    fresh = lambda df, *names: df.select(*(F.col(c).alias(c) for c in names))  # noqa: E731  new attributes: both sides stem from one table
    parts = fresh(queries, *keys, "entry", "depth", "label", "vector").groupBy(*keys).cogroup(fresh(members, *keys, "label", "vector", "ids").groupBy(*keys)).applyInArrow(kernel, "entry bigint, depth int, vec_id bigint, score double, same double")
    # each part holds its own best, so the best of all parts are among them
    best = Window.partitionBy("entry", "depth").orderBy(F.desc("score"), "vec_id")
    top = parts.distinct().withColumn("place", F.row_number().over(best)).where(F.col("place") <= k + 1)
    found = top.groupBy("entry", "depth").agg(F.array_sort(F.collect_list(F.struct("place", "vec_id", "score", "same"))).alias("near"))
    others = F.slice("near", 2, k)  # the first is the query itself, or its copy
    enough = F.array_max(F.filter(F.sequence(F.lit(0), "depth"), lambda d: expected_recall(others, d, trees) >= recall))
    wanted = F.when(F.size("near") <= k, F.lit(0)).otherwise(enough)
    return found.withColumn("next", F.when(F.col("depth") == 0, 0).otherwise(F.greatest(wanted, F.col("depth") - STEP)))
