"""Suffix-array dedup: every byte that a repeated string of ``LENGTH`` bytes covers is removed.

The same search over words (separated by ASCII white space, told apart by 64-bit hashes) finds the passages of
``PASSAGE_WORDS`` words that start at two places; they are counted, not removed.  Below, symbols are bytes or words.

Every string of that length has one anchor: its k-gram of least hash.  Equal strings have equal anchors, so the
strings of one anchor (a run of starts, the anchor's context) meet by the anchor's hash alone:

* contexts that are equal as a whole are counted before they travel; all their strings are repeated;
* different contexts of one anchor meet in a shard as bytes.  There a suffix array of their concatenation gives its
  Burrows-Wheeler transform, and breadth-first backward extension splits the intervals of equal prefixes by
  increasing length until the length is reached; intervals that still hold two suffixes are repeated strings;
* an anchor with more different contexts than a shard takes (a passage that very many documents share) has its
  strings counted by their own 64-bit hash below the anchor's, summed within tasks first.

Texts are joined by their 64-bit hash and byte length.  Defined results: a null text counts as empty; texts
shorter than the length lose nothing; repeated rows remove each other whole; ids may be null or repeated; extra
columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from grainmine.llm.common import discard, map_batches, materialise
from grainmine.llm.shingles import Powers, mix, word_spans

LENGTH = 400
#: Bytes of an anchor's k-gram; the rest of the length is the span that the least hash is taken over.
GRAM = 64
#: Bytes of contexts in a shard, and different contexts of one anchor that it takes; for words eight times as many,
#: which are as many symbols.
SHARD_BYTES = 1_000_000
ANCHOR_CONTEXTS = 1000
#: Strings of one anchor are told apart by their distance from it in steps of so many bytes.
GRID = 48
#: Words of a repeated passage: over fifty.
PASSAGE_WORDS = 51
_PLACE = np.uint64((1 << 31) - 1)


@dataclass(frozen=True)
class Symbols:
    """What strings are made of: bytes of one symbol, symbols of an anchor's gram, and the grid of a shard's parts."""

    kind: type
    gram: int
    grid: int

    @property
    def width(self) -> int:
        return np.dtype(self.kind).itemsize

    def of(self, raw: bytes, powers: Powers) -> np.ndarray:
        return np.frombuffer(raw, np.uint8) if self.width == 1 else word_spans(raw, powers)[0]


BYTES = Symbols(np.uint8, GRAM, GRID)
WORDS = Symbols(np.uint64, 8, 16)


def running_sums(data: np.ndarray, powers: Powers) -> tuple[np.ndarray, np.ndarray]:
    up, down = powers.to(len(data) + 1)
    sums = np.empty(len(data) + 1, np.uint64)
    sums[0] = 0
    np.cumsum((data.astype(np.uint64) + np.uint64(1)) * up[: len(data)], out=sums[1:])
    return sums, down


def gram_hashes(data: np.ndarray, n: int, powers: Powers) -> np.ndarray:
    """Hash of the n symbols from each start."""
    sums, down = running_sums(data, powers)
    return mix((sums[n:] - sums[:-n]) * down[: len(data) - n + 1])


def sliding_least(x: np.ndarray, w: int) -> np.ndarray:
    """Least of each w neighbours, by running minima of blocks from both sides."""
    n = len(x)
    padded = np.full(-(-n // w) * w, np.iinfo(x.dtype).max, x.dtype)
    padded[:n] = x
    rows = padded.reshape(-1, w)
    ahead = np.minimum.accumulate(rows, axis=1).reshape(-1)
    behind = np.minimum.accumulate(rows[:, ::-1], axis=1)[:, ::-1].reshape(-1)
    return np.minimum(behind[: n - w + 1], ahead[w - 1 : n])


def anchors(data: np.ndarray, powers: Powers, length: int = LENGTH, gram: int = GRAM) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Anchor hash, first and last start of each run of strings with one anchor, and the anchor's place."""
    if len(data) < length:
        empty = np.zeros(0, np.int64)
        return empty.astype(np.uint64), empty, empty, empty
    hashes = gram_hashes(data, gram, powers)
    keys = (mix(hashes) & ~_PLACE) | np.arange(len(hashes), dtype=np.uint64)
    at = (sliding_least(keys, length - gram + 1) & _PLACE).astype(np.int64)
    first = np.flatnonzero(np.diff(at, prepend=-1))
    return hashes[at[first]], first, np.append(first[1:], len(at)) - 1, at[first]


def suffix_order(text: np.ndarray, ends: np.ndarray, least: int, bits: int = 9) -> tuple[np.ndarray, np.ndarray]:
    """Suffixes ordered by at least ``least`` symbols (then by place), and the place of each in that order.

    Symbol 0 closes a context; closings differ from one another, the earlier the smaller.  As many symbols of so
    many bits as 63 hold make the first key; ranks are then doubled.
    """
    n = len(text)
    taken = 63 // bits
    symbols = np.concatenate((text, np.zeros(taken + 1, text.dtype))).astype(np.int64)
    key = symbols[:n].copy()
    for k in range(1, taken):
        key <<= bits
        key |= symbols[k : k + n]
    # what follows a closing symbol does not count; suffixes that reach one are alone, in order of place
    reach = np.zeros(n, bool)
    for near in range(taken):
        at = ends[np.diff(ends, prepend=-1) > near] - near
        reach[at] = True
        key[at] &= ~np.int64((1 << bits * (taken - 1 - near)) - 1)
    order = np.argsort(key, kind="stable")
    rank = np.empty(n, np.int64)
    alone = reach[order]
    new = np.r_[True, (np.diff(key[order]) != 0) | alone[1:] | alone[:-1]]
    rank[order] = np.maximum.accumulate(np.where(new, np.arange(n), 0))  # the first row of the own group
    done = taken
    rows = _shared_rows(new)
    while done < least and len(rows):
        at = order[rows]
        after = np.where(at + done < n, rank[np.minimum(at + done, n - 1)], -1)
        own = rank[at]
        pick = np.argsort(own * (n + 1) + after, kind="stable")
        at, own, after = at[pick], own[pick], after[pick]
        order[rows] = at
        new = np.r_[True, (np.diff(own) != 0) | (np.diff(after) != 0)]
        rank[at] = np.maximum.accumulate(np.where(new, rows, 0))
        rows = rows[_shared_rows(new)]
        done *= 2
    place = np.empty(n, np.int64)
    place[order] = np.arange(n)
    return order, place


def _shared_rows(new: np.ndarray) -> np.ndarray:
    """Rows of groups of two and more, given where groups begin."""
    return np.flatnonzero(~(new & np.r_[new[1:], True]))


def repeated_starts(contexts: list[bytes], length: int = LENGTH, symbols: Symbols = BYTES) -> np.ndarray:
    """Starts, in the contexts joined with one closing symbol each, of strings that start at two places.

    Intervals of the suffix order hold the suffixes with one common prefix.  The prefix grows by one symbol to
    the left a round: an interval's first row before each symbol maps to the first row of the longer prefix.  Only
    intervals that the last round split are gone through, so common prefixes appear by increasing length.
    """
    sizes = np.array([len(c) // symbols.width + 1 for c in contexts], np.int64)
    ends = np.cumsum(sizes) - 1
    n = int(sizes.sum())
    joined = np.frombuffer(b"".join(contexts), symbols.kind)
    if symbols.width > 1:  # numbered densely
        joined = np.unique(joined, return_inverse=True)[1]
    text = np.zeros(n, np.int32 if symbols.width > 1 else np.int16)
    inner = np.ones(n, bool)
    inner[ends] = False
    text[inner] = joined.astype(text.dtype) + 1
    order, place = suffix_order(text, ends, length, 9 if symbols.width == 1 else int(text.max(initial=1)).bit_length())
    back = place[order - 1]  # row of the suffix one symbol longer; the transform's symbol is the one before
    inner = text[order - 1] != 0
    head = text[order]
    edge = np.r_[True, (np.diff(head) != 0) | (head[1:] == 0)]
    starts = np.flatnonzero(edge)
    # of each row: does its longer prefix open the rows of a symbol, and which row has the longer prefix just before it
    opens = np.r_[True, np.diff(head) != 0][back]
    ahead = place[np.where(order + 1 < n, order + 1, 0)]  # the inverse
    same = np.r_[-1, ahead[:-1]][back]
    stops = np.append(starts[1:], n)
    start_of = np.repeat(starts, stops - starts)
    stop_at = np.zeros(n, np.int64)
    stop_at[starts] = stops
    known = np.zeros(n, bool)
    known[starts] = True
    rows = np.arange(n)
    for _ in range(length - 1):
        rows = rows[inner[rows]]
        new = back[rows[opens[rows] | (same[rows] < start_of[rows])]]
        new = np.sort(new[~known[new]])  # one a longer prefix, so no value comes twice
        if len(new) == 0:
            break
        known[new] = True
        owner = start_of[new]
        cuts = np.sort(np.concatenate((owner[np.r_[True, owner[1:] != owner[:-1]]], new)))
        stops = np.minimum(np.append(cuts[1:], n), stop_at[start_of[cuts]])
        size = stops - cuts
        ends_at = np.cumsum(size)
        rows = np.repeat(cuts - (ends_at - size), size)
        rows += np.arange(len(rows))
        start_of[rows] = np.repeat(cuts, size)
        stop_at[cuts] = stops
    alone = stop_at[start_of] - start_of == 1
    found = np.sort(order[~alone])
    closing = ends[np.searchsorted(ends, found)]
    return found[closing - found >= length]


def runs(starts: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray]:
    """Sorted starts of covered strings to runs of consecutive starts, as (from, to) of the bytes they cover."""
    if len(starts) == 0:
        return starts, starts
    cut = np.flatnonzero(np.diff(starts) != 1)
    return starts[np.r_[0, cut + 1]], starts[np.r_[cut, len(starts) - 1]] + length


def anchor_table(docs: DataFrame, length: int, gram: int, symbols: Symbols = BYTES) -> DataFrame:
    """doc_id, h, n, anchor, context (hash of its bytes), first, last, place (of the anchor)."""

    def make():
        powers, number = Powers(), xxhash.xxh3_64_intdigest

        def kernel(batch: pa.RecordBatch) -> dict:
            parts, at = [], []
            for i, value in enumerate(batch.column("text")):
                data = symbols.of(value.as_py() or b"", powers)
                if len(data) < length:
                    continue
                found, first, last, place = anchors(data, powers, length, gram)
                view = memoryview(data)
                whole = [number(view[a : b + length]) for a, b in zip(first.tolist(), last.tolist(), strict=True)]
                parts.append((found, np.array(whole, np.uint64), first, last, place))
                at.append(np.full(len(found), i))
            join = lambda k, kind: np.concatenate([p[k] for p in parts]).astype(kind) if parts else np.zeros(0, kind)
            rows = pa.array(np.concatenate(at) if at else np.zeros(0, np.int64))
            return {c: batch.column(c).take(rows) for c in ("doc_id", "h", "n")} | {"anchor": join(0, np.uint64).view(np.int64), "context": join(1, np.uint64).view(np.int64), "first": join(2, np.int32), "last": join(3, np.int32), "place": join(4, np.int32)}

        return kernel

    return map_batches(docs, "doc_id bigint, h bigint, n bigint, anchor bigint, context bigint, first int, last int, place int", make)


def repeated_spans(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", length: int = LENGTH, gram: int | None = None, shard_bytes: int = SHARD_BYTES, anchor_contexts: int = ANCHOR_CONTEXTS, symbols: Symbols = BYTES) -> DataFrame:
    """h, n (hash and bytes of a text), from, to: what repeated strings cover, in symbols and not merged; a written table."""
    if length < max(gram or symbols.gram, symbols.grid):
        raise ValueError("strings are shorter than an anchor's gram or the grid of their parts")
    docs = _docs(df, id_col, text_col)
    found = materialise(anchor_table(docs, length, gram or symbols.gram, symbols))
    # a table of its own, so that the join below stands alone in its stage and a hot anchor's rows can be split
    twice = materialise(found.groupBy("anchor").agg(F.count("*").alias("places")).where("places > 1").select("anchor"))
    met = materialise(found.join(twice, "anchor", "left_semi"))
    discard(found, twice)
    contexts = met.groupBy("anchor", "context").agg(F.count("*").alias("copies"), F.min(F.struct("doc_id", "h", "n", "first", "last", "place")).alias("one"))
    different = contexts.groupBy("anchor").agg(F.count("*").alias("different"))
    contexts = materialise(contexts.join(different, "anchor"))
    whole = met.join(contexts.where("copies > 1").select("anchor", "context"), ["anchor", "context"], "left_semi").select("h", "n", F.col("first").alias("from"), (F.col("last") + length).alias("to"))
    wanted = contexts.where("different > 1").select("anchor", "copies", "different", "one.*")
    pieces = materialise(_cut(docs, wanted, length, symbols))
    # a shard takes as many symbols of either kind
    shard_bytes, anchor_contexts = shard_bytes * symbols.width, anchor_contexts * symbols.width
    usual = pieces.where(F.col("different") <= anchor_contexts)
    total = usual.agg(F.sum(F.length("piece"))).first()[0] or 0
    shards = max(1, -(-total // shard_bytes))

    def kernel(key: tuple, table: pa.Table) -> pa.Table:
        return shard_spans(table, length, symbols)

    sharded = usual.withColumn("shard", F.pmod(F.xxhash64("anchor"), F.lit(shards))).groupBy("shard").applyInArrow(kernel, "h bigint, n bigint, from int, to int")
    spans = whole.unionByName(sharded).unionByName(_counted(pieces.where(F.col("different") > anchor_contexts), length, symbols))
    spans = materialise(spans.distinct())
    discard(met, contexts, pieces)
    return spans


def shard_spans(table: pa.Table, length: int, symbols: Symbols = BYTES) -> pa.Table:
    """Spans of the contexts that stand for one place; those of several are covered whole already.

    A context falls into parts by the distance of its strings from the anchor, on a grid.  All strings of a part hold
    its core, so a part whose core stands nowhere else has none to give; equal parts give all they have.
    """
    grid, width = symbols.grid, symbols.width
    table = table.combine_chunks()
    pieces, anchor = table.column("piece").to_pylist(), table.column("anchor").to_pylist()
    first, place, copies = (table.column(c).to_pylist() for c in ("first", "place", "copies"))
    cores: dict[tuple, list] = {}
    for i, piece in enumerate(pieces):
        high = place[i] - first[i]  # distance of the first string from the anchor; the last is nearer
        low = high - (len(piece) // width - length)
        for t in range(low // grid, high // grid + 1):
            begin = high - min(high, t * grid + grid - 1)
            stop = high - max(low, t * grid)
            core = high - t * grid
            key = (anchor[i], t, piece[core * width : (core + length - grid + 1) * width])
            cores.setdefault(key, []).append((i, begin, stop))
    parts: dict[tuple, list] = {}
    for (name, t, _), own in cores.items():
        if len(own) > 1 and any(copies[i] == 1 for i, _, _ in own):
            for i, begin, stop in own:
                parts.setdefault((name, t, begin - (place[i] - first[i]), pieces[i][begin * width : (stop + length) * width]), []).append((i, begin))
    at, low_, high_ = [], [], []
    contexts = [k[3] for k in parts]
    starts = repeated_starts(contexts, length, symbols) if contexts else np.zeros(0, np.int64)
    ends = np.cumsum([len(c) // width + 1 for c in contexts])
    cut = np.searchsorted(starts, np.r_[0, ends].astype(np.int64))
    for k, own in enumerate(parts.values()):
        whole = len(own) > 1
        if not whole and (copies[own[0][0]] > 1 or cut[k] == cut[k + 1]):
            continue
        base = int(ends[k]) - len(contexts[k]) // width - 1
        for i, begin in own:
            if copies[i] > 1:
                continue
            if whole:
                a, b = np.array([begin + first[i]]), np.array([begin + first[i] + len(contexts[k]) // width])
            else:
                a, b = runs(starts[cut[k] : cut[k + 1]] - base + begin + first[i], length)
            at.append(np.full(len(a), i))
            low_.append(a)
            high_.append(b)
    rows = pa.array(np.concatenate(at) if at else np.zeros(0, np.int64))
    join = lambda x: pa.array(np.concatenate(x).astype(np.int32) if x else np.zeros(0, np.int32))
    return pa.table({"h": table.column("h").take(rows), "n": table.column("n").take(rows), "from": join(low_), "to": join(high_)})


def _docs(df: DataFrame, id_col: str, text_col: str) -> DataFrame:
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    return df.select(F.col(id_col).cast("bigint").alias("doc_id"), F.xxhash64(text).alias("h"), F.octet_length(text).cast("bigint").alias("n"), text.cast("binary").alias("text"))


def _cut(docs: DataFrame, wanted: DataFrame, length: int, symbols: Symbols) -> DataFrame:
    """The wanted contexts as the bytes of their symbols; each text brings its own, so a text travels once."""
    by_text = wanted.groupBy("doc_id", "h", "n").agg(F.collect_list(F.struct("anchor", "copies", "different", "first", "last", "place")).alias("wants"))
    same = docs["doc_id"].eqNullSafe(by_text["doc_id"]) & (docs["h"] == by_text["h"]) & (docs["n"] == by_text["n"])
    rows = docs.join(by_text, same).select(docs["h"], docs["n"], docs["text"], by_text["wants"])

    def make():
        powers = Powers()

        def kernel(batch: pa.RecordBatch) -> dict:
            out: dict = {k: [] for k in ("h", "n", "anchor", "copies", "different", "first", "place", "piece")}
            for h, n, text, wants in zip(*(batch.column(c) for c in ("h", "n", "text", "wants")), strict=True):
                raw, width = text.as_py(), symbols.width
                if width > 1:
                    raw = symbols.of(raw, powers).tobytes()
                for w in wants.as_py():
                    row = (h.as_py(), n.as_py(), w["anchor"], w["copies"], w["different"], w["first"], w["place"], raw[w["first"] * width : (w["last"] + length) * width])
                    for k, v in zip(out, row, strict=True):
                        out[k].append(v)
            return out

        return kernel

    return map_batches(rows, "h bigint, n bigint, anchor bigint, copies bigint, different bigint, first int, place int, piece binary", make)


def _counted(pieces: DataFrame, length: int, symbols: Symbols) -> DataFrame:
    """Spans of the strings of very frequent anchors, by counting the strings' hashes."""

    def make():
        powers = Powers()

        def kernel(batch: pa.RecordBatch) -> dict:
            hashes = [gram_hashes(np.frombuffer(v.as_py(), symbols.kind), length, powers) for v in batch.column("piece")]
            sizes = np.array([len(x) for x in hashes], np.int64)
            rows = pa.array(np.repeat(np.arange(len(sizes)), sizes))
            starts = np.concatenate([np.arange(len(x)) for x in hashes]) if hashes else np.zeros(0, np.int64)
            start = starts + np.repeat(batch.column("first").to_numpy(), sizes)
            string = np.concatenate(hashes) if hashes else np.zeros(0, np.uint64)
            return {c: batch.column(c).take(rows) for c in ("h", "n", "anchor", "copies")} | {"start": start.astype(np.int32), "string": string.view(np.int64)}

        return kernel

    rows = map_batches(pieces.select("h", "n", "anchor", "copies", "first", "piece"), "h bigint, n bigint, anchor bigint, copies bigint, start int, string bigint", make)
    often = rows.groupBy("anchor", "string").agg(F.sum("copies").alias("copies")).where("copies > 1").select("anchor", "string")
    hit = rows.where("copies = 1").join(often, ["anchor", "string"], "left_semi")
    return hit.select("h", "n", F.col("start").alias("from"), (F.col("start") + length).alias("to"))


def merged(low: np.ndarray, high: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Maximal runs of covered symbols; neighbours that touch are one."""
    if len(low) < 2:
        return low, high
    order = np.argsort(low, kind="stable")
    low, high = low[order], np.maximum.accumulate(high[order])
    new = np.r_[True, low[1:] > high[:-1]]
    at = np.flatnonzero(new)
    return low[at], high[np.r_[at[1:] - 1, len(low) - 1]]


def _span_lists(column: pa.ListArray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Merged spans of each row; none where the list is null."""
    low, high = (column.values.field(k).to_numpy(zero_copy_only=False) for k in ("from", "to"))
    cuts, valid = column.offsets.to_numpy(), column.is_valid().to_numpy(zero_copy_only=False)
    for i in range(len(column)):
        a, b = (cuts[i], cuts[i + 1]) if valid[i] else (0, 0)
        yield merged(low[a:b], high[a:b])


def remove_repeats(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", length: int = LENGTH, with_text: bool = False, passage_words: int | None = None, **options) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256; ``with_text`` adds the bytes that stay and the removed spans.

    ``passage_words`` adds n_passages and n_passage_words: maximal runs of words, and words, in repeated passages of so
    many words, whatever their bytes.  0 for texts of fewer words.
    """
    docs = _docs(df, id_col, text_col)
    found = repeated_spans(df, id_col, text_col, length, **options).withColumn("of_words", F.lit(False))
    if passage_words:
        sizes = {k: v for k, v in options.items() if k not in ("gram", "symbols")}
        found = found.unionByName(repeated_spans(df, id_col, text_col, passage_words, symbols=WORDS, **sizes).withColumn("of_words", F.lit(True)))
    span = F.struct("from", "to")
    # written first: the join with the texts then stands alone, and a text of very many copies can be split
    spans = materialise(found.groupBy("h", "n").agg(F.collect_list(F.when(~F.col("of_words"), span)).alias("spans"), F.collect_list(F.when(F.col("of_words"), span)).alias("passages")))
    rows = docs.join(spans, (docs["h"] == spans["h"]) & (docs["n"] == spans["n"]), "left").select(docs["doc_id"], docs["text"], spans["spans"], spans["passages"])
    schema = "doc_id bigint, n_bytes bigint, n_removed bigint, n_spans bigint, kept_sha256 string"
    schema += ", n_passages bigint, n_passage_words bigint" if passage_words else ""
    schema += ", kept binary, removed array<struct<from:int,to:int>>" if with_text else ""

    def make():
        def kernel(batch: pa.RecordBatch) -> dict:
            out: dict = {k: [] for k in ("n_bytes", "n_removed", "n_spans", "kept_sha256", "n_passages", "n_passage_words", "kept", "removed")}
            for text, (low, high), (begin, end) in zip(batch.column("text"), _span_lists(batch.column("spans")), _span_lists(batch.column("passages")), strict=True):
                raw = kept = text.as_py()
                cut = []
                if len(low):
                    cut = list(zip(low.tolist(), high.tolist(), strict=True))
                    edges = [0, *(x for pair in cut for x in pair), len(raw)]
                    kept = b"".join(raw[a:b] for a, b in zip(edges[0::2], edges[1::2], strict=True))
                row = (len(raw), len(raw) - len(kept), len(cut), hashlib.sha256(kept).hexdigest(), len(begin), int((end - begin).sum()), kept if with_text else None, [{"from": a, "to": b} for a, b in cut] if with_text else None)
                for k, v in zip(out, row, strict=True):
                    out[k].append(v)
            return {"doc_id": batch.column("doc_id")} | out

        return kernel

    return map_batches(rows, schema, make)
