"""N-gram Jaccard join: MinHash LSH forest, then exact verification.

Texts of equal shingle sets are one class entry with a count.  A tree of the forest is a prefix trie of all entries'
signatures, rotated to start at the tree's own hashes and kept as one sorted array.  Every entry looks at the entry
before it, with which it shares its longest prefix, and, until one is like it, further back under ever shorter prefixes,
down to the length at which 1 - (1 - threshold^length)^trees still reaches the target recall.  Like it: sketches of
the whole signatures agree nearly to the threshold, so that texts which share one frequent passage are passed over.
Each entry takes at most one link a tree, so links stay linear in a group of copies.  What hangs together is a
neighbourhood.  Neighbourhoods are verified whole: shingle sets are compared exactly inside the kernels, in pairs of
blocks of bounded size, which add up links without writing pairs; the number of links asks for every pair once.

Defined results: words are separated by white space, A-Z count as a-z; a text of one to four words is one shingle; texts
without words, null ones included, are one another's copies and link to nothing else; a null id takes part, and a
class of null ids only gets a negative id made from its shingles; repeated rows are copies; an empty table gives no rows.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from grainmine.llm.common import discard, give_back, map_batches, materialise
from grainmine.llm.components import connected_components
from grainmine.llm.shingles import MinHash, Powers, key_of, mix, shingle_set

THRESHOLD = (4, 5)
TREES = 24
RECALL = 0.999
HASHES = 144
#: Hashes of a path, as a multiple of the shortest prefix.
PATH = 2
#: Rows of a range of the sorted tries, and of its first and last rows that are walked across its edges.
RANGE = 300_000
EDGE = 8
#: Agreement of signatures below threshold minus this (five deviations at the threshold) makes no neighbour.
SLACK = 0.2
BLOCK = 256


def last_depth(threshold: float, trees: int, recall: float) -> int:
    """The longest prefix whose forest reaches the recall at the threshold."""
    depth = 1
    while 1 - (1 - threshold ** (depth + 1)) ** trees >= recall:
        depth += 1
    return depth


def signatures(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, key (of the shingle set), signature (packed 32-bit numbers) of each row."""

    def make():
        powers, hashes = Powers(), MinHash(HASHES)

        def kernel(batch: pa.RecordBatch) -> dict:
            keys, packed = [], []
            last: tuple[bytes, bytes, bytes] | None = None
            for value in batch.column(1):
                raw = value.as_py() or b""
                if last is None or last[0] != raw:
                    shingles = shingle_set(raw, powers)
                    last = raw, key_of(shingles), hashes.signature(shingles).tobytes() if len(shingles) else b""
                keys.append(last[1])
                packed.append(last[2])
            return {"doc_id": batch.column(0), "text_hash": batch.column(2), "key": keys, "signature": packed}

        return kernel

    rows = df.select(F.col(id_col).cast("bigint").alias("doc_id"), F.col(text_col).cast("binary").alias("text"), F.xxhash64(text_col).alias("text_hash"))
    return map_batches(rows, "doc_id bigint, text_hash bigint, key binary, signature binary", make)


def packed(rows: np.ndarray) -> pa.Array:
    """One binary value a row of a two-dimensional array."""
    rows = np.ascontiguousarray(rows)
    width = rows.strides[0]
    return pa.Array.from_buffers(pa.binary(), len(rows), [None, pa.py_buffer(np.arange(len(rows) + 1, dtype=np.int32) * np.int32(width)), pa.py_buffer(rows)])


def unpacked(column: pa.ChunkedArray, kind: str) -> np.ndarray:
    return np.frombuffer(b"".join(column.to_pylist()), kind).reshape(len(column), -1)


TRIE = "tree int, path binary, entry bigint, sketch binary"


def rotations(entries: DataFrame, depth: int, trees: int) -> DataFrame:
    """One row a tree and entry: the path (the tree's hashes, ``PATH`` times the shortest prefix, ordered as bytes) and a sketch of the signature."""
    places = (np.arange(depth * PATH)[None, :] + (np.arange(trees) * HASHES // trees)[:, None]) % HASHES

    def make():
        def kernel(batch: pa.RecordBatch) -> dict:
            n = batch.num_rows
            sig = mix(np.frombuffer(b"".join(batch.column("signature").to_pylist()), np.uint32).reshape(n, HASHES).astype(np.uint64))
            # sixteen bits a hash tell prefixes; two others a hash estimate the likeness of whole signatures
            paths = (sig & np.uint64(0xFFFF)).astype(">u2")[:, places].reshape(n * trees, -1)
            low = ((sig >> np.uint64(32)) & np.uint64(3)).astype(np.uint8)
            sketch = np.packbits(np.concatenate((low >> 1, low & 1), axis=1), axis=1)
            return {"tree": np.tile(np.arange(trees, dtype=np.int32), n), "path": packed(paths), "entry": np.repeat(batch.column("entry").to_numpy(), trees), "sketch": packed(np.repeat(sketch, trees, axis=0))}

        return kernel

    return map_batches(entries.select("entry", "signature"), TRIE, make)


def agreement(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Estimated similarity by rows of sketches: equal pairs of bits, less the quarter that agree by chance."""
    apart = (a ^ b).reshape(len(a), 2, HASHES // 8)
    equal = 1 - np.bitwise_count(apart[:, 0] | apart[:, 1]).sum(axis=1) / HASHES
    return (equal - 0.25) / 0.75


def nearest_before(paths: np.ndarray, sketches: np.ndarray, depth: int, least: float) -> np.ndarray:
    """For each row of a sorted trie the nearest row before it that is like it and shares ``depth`` symbols; -1 if none does.

    The row just before shares the longest prefix; every step back shortens it, down to the depth of the target recall.
    """
    n = len(paths)
    found = np.full(n, -1, np.int64)
    new = np.r_[True, (paths[1:, :depth] != paths[:-1, :depth]).any(axis=1)]
    begin = np.maximum.accumulate(np.where(new, np.arange(n), 0))
    at, back = np.flatnonzero(~new), 1
    while len(at):
        hit = agreement(sketches[at], sketches[at - back]) >= least
        found[at[hit]] = at[hit] - back
        back += 1
        at = at[~hit]
        at = at[at - back >= begin[at]]
    return found


def trie_links(entries: DataFrame, depth: int, trees: int, least: float) -> DataFrame:
    """(a, b): what the sorted tries make neighbours, at most one link a row.

    A range of the sorted rows is one task, so a prefix that very many share is split.  The first and last rows of every
    range are walked once more together, across its edges; there are ``2 * EDGE`` of them a range.
    """
    schema = pa.schema([("a", pa.int64()), ("edge", pa.bool_()), ("tree", pa.int32()), ("path", pa.binary()), ("entry", pa.int64()), ("sketch", pa.binary())])

    def walk(batches):
        table = pa.Table.from_batches(list(batches)) if (batches := list(batches)) else None
        if table is None or table.num_rows == 0:
            return
        # the tree is a path's first symbol: no run crosses trees
        paths = np.concatenate((table.column("tree").to_numpy().astype(np.uint16)[:, None], unpacked(table.column("path"), ">u2")), axis=1)
        entry = table.column("entry").to_numpy()
        before = nearest_before(paths, unpacked(table.column("sketch"), "u1"), depth + 1, least)
        at = np.flatnonzero(before >= 0)
        none = pa.nulls(len(at), pa.binary())
        yield pa.RecordBatch.from_arrays([pa.array(entry[before[at]]), pa.array(np.zeros(len(at), bool)), pa.array(np.zeros(len(at), np.int32)), none, pa.array(entry[at]), none], schema=schema)
        rim = table.take(pa.array(np.unique([*range(min(EDGE, len(entry))), *range(max(0, len(entry) - EDGE), len(entry))]))).combine_chunks()
        yield from (pa.RecordBatch.from_arrays([b.column("entry"), pa.array(np.ones(b.num_rows, bool)), *(b.column(c) for c in ("tree", "path", "entry", "sketch"))], schema=schema) for b in rim.to_batches())
        give_back()

    order = ("tree", "path", "entry")
    spark = entries.sparkSession
    ranges = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-entries.count() * trees // RANGE))
    rows = rotations(entries, depth, trees).repartitionByRange(ranges, *order).sortWithinPartitions(*order)
    walked = materialise(rows.mapInArrow(walk, "a bigint, edge boolean, " + TRIE))
    rim = walked.where("edge").select("tree", "path", "entry", "sketch").coalesce(1).sortWithinPartitions(*order)
    return walked.where("not edge").select("a", F.col("entry").alias("b")).union(rim.mapInArrow(walk, "a bigint, edge boolean, " + TRIE).where("not edge").select("a", F.col("entry").alias("b"))).distinct()


def verify(key: tuple, table: pa.Table, threshold: tuple[int, int]) -> pa.Table:
    """Exact links of one pair of blocks: per entry the rows that its linked entries stand for, and its local root.

    Shingles that one set alone holds cannot match; the others are bits, and a pair's common shingles are counted bits.
    """
    first, second = key[1].as_py(), key[2].as_py()
    entries = table.column("entry").to_numpy()
    block, copies = table.column("block").to_numpy(), table.column("copies").to_numpy()
    sets = [np.frombuffer(v.as_py(), np.uint64) for v in table.column("shingles")]
    n, sizes = len(sets), np.array([len(s) for s in sets], np.int64)
    everything = np.concatenate(sets) if n else np.zeros(0, np.uint64)
    _, column, seen = np.unique(everything, return_inverse=True, return_counts=True)
    shared = seen > 1
    place = np.cumsum(shared) - 1
    bits = np.zeros((n, (int(shared.sum()) + 63) // 64 or 1), np.uint64)
    owner = np.repeat(np.arange(n), sizes)
    keep = shared[column]
    at = place[column[keep]]
    np.bitwise_or.at(bits, (owner[keep], at >> 6), np.uint64(1) << (at & 63).astype(np.uint64))
    num, den = threshold
    links, root = np.zeros(n, np.int64), np.arange(n)

    def top(i: int) -> int:
        while root[i] != i:
            root[i] = root[root[i]]
            i = root[i]
        return i

    later = np.flatnonzero(block == second)
    for i in np.flatnonzero(block == first):
        others = later[later > i] if first == second else later
        if len(others) == 0:
            continue
        common = np.bitwise_count(bits[i] & bits[others]).sum(axis=1, dtype=np.int64)
        hit = others[(num + den) * common >= num * (sizes[i] + sizes[others])]
        links[i] += copies[hit].sum()
        links[hit] += copies[i]
        for j in hit:
            x, y = top(int(i)), top(int(j))
            if x != y:
                low, high = (x, y) if entries[x] < entries[y] else (y, x)
                root[high] = low
    return pa.table({"entry": entries, "links": links, "root": entries[[top(i) for i in range(n)]] if n else entries})


def join(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", threshold: tuple[int, int] = THRESHOLD, trees: int = TREES, recall: float = RECALL) -> DataFrame:
    """Per row: doc_id, class_id (least id of its component of links) and n_links (other rows of at least that similarity); key tells equal sets, text_hash equal texts."""
    share = threshold[0] / threshold[1]
    depth = last_depth(share, trees, recall)
    signed = materialise(signatures(df, id_col, text_col))
    own_id = F.coalesce(F.min("doc_id"), -F.pmod(F.min(F.xxhash64("key")), F.lit(1 << 62)) - 1)
    # an entry's number is 64 bits of its set's 128-bit key
    entries = materialise(signed.groupBy("key").agg(own_id.alias("own_id"), F.min("doc_id").alias("one_id"), F.count("*").alias("copies"), F.any_value("signature").alias("signature")).withColumn("entry", F.xxhash64("key")))
    worded = entries.where(F.length("signature") > 0)
    near = connected_components(trie_links(worded, depth, trees, share - SLACK))
    near = near.join(near.groupBy("label").agg(F.ceil(F.count("*") / BLOCK).cast("int").alias("blocks")), "label")
    members = materialise(near.join(entries.select("entry", "key", "copies", "one_id"), near["node"] == entries["entry"]).select("label", "entry", "copies", "blocks", "key", "one_id", F.pmod(F.xxhash64("entry"), F.col("blocks")).cast("int").alias("block")))
    sets = _sets(df, members, id_col, text_col)
    pairs = sets.withColumn("with", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    pairs = pairs.select("label", F.least("block", "with").alias("i"), F.greatest("block", "with").alias("j"), "block", "entry", "copies", "shingles")
    checked = materialise(pairs.groupBy("label", "i", "j").applyInArrow(lambda key, table: verify(key, table, threshold), "entry bigint, links bigint, root bigint"))
    discard(members)
    classes = connected_components(checked.where("entry <> root").select(F.col("entry").alias("a"), F.col("root").alias("b")))
    linked = checked.groupBy("entry").agg(F.sum("links").alias("links"))
    named = entries.join(classes, entries["entry"] == classes["node"], "left").join(linked, "entry", "left")
    named = named.select("key", F.coalesce("label", "entry").alias("class"), (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links"), "own_id")
    least = named.groupBy("class").agg(F.min("own_id").alias("class_id"))
    # written first: the join with the rows then stands alone, and a set of very many copies can be split
    result = materialise(named.join(least, "class").select("key", "class_id", "n_links"))
    discard(checked, entries)
    return signed.select("doc_id", "text_hash", "key").join(result, "key")


def _sets(df: DataFrame, members: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """The members with their shingles, made again from one text of each."""

    def make():
        powers = Powers()

        def kernel(batch: pa.RecordBatch) -> dict:
            sets = [shingle_set(v.as_py() or b"", powers) for v in batch.column("text")]
            return {"key": [key_of(s) for s in sets], "shingles": [s.tobytes() for s in sets]}

        return kernel

    ids = members.select(F.col("one_id").alias("doc_id")).distinct()
    rows = df.select(F.col(id_col).cast("bigint").alias("doc_id"), F.col(text_col).cast("binary").alias("text"))
    texts = rows.join(ids, rows["doc_id"].eqNullSafe(ids["doc_id"]), "left_semi")
    made = map_batches(texts.select("text"), "key binary, shingles binary", make).dropDuplicates(["key"])
    return members.drop("one_id").join(made, "key")


def keep_one(df: DataFrame) -> DataFrame:
    """One row of each class, with the columns of ``df``: the one of the least id (null last; of equal ids, the least text hash)."""
    order = F.min(F.struct(F.col("doc_id").isNull().alias("no_id"), "doc_id", "text_hash"))
    kept = join(df).groupBy("class_id").agg(order.alias("kept")).select(F.col("kept.doc_id").alias("jc_id"), F.col("kept.text_hash").alias("jc_hash"))
    rows = df.withColumn("jc_text", F.xxhash64("text"))
    return rows.join(kept, rows["doc_id"].eqNullSafe(kept["jc_id"]) & (rows["jc_text"] == kept["jc_hash"])).dropDuplicates(["jc_id", "jc_hash"]).select(*(rows[c] for c in df.columns))
