"""Line dedup by a log-template tree: lines of a template that recurs across documents are dropped.

The tree has a fixed depth: token count, then the ``LEADING`` first tokens.  Tokens that hold a digit, ``://`` or ``@`` are
variable at once.  The lines of one leaf are generalised by what their places hold: a token that stands at its place in at
least ``MIN_TEXTS`` of the leaf's texts is constant, any other is variable, wherever it stands.  As a variable word
may itself be frequent, a line is offered under stricter readings too, where a constant token has to stand in a
sixteenth and in a quarter of the leaf's texts.  A generalised template keeps at least two thirds of its tokens and
``MIN_CONSTANT`` of them as constants; the whole line (its variable tokens masked) is a template at any length.  A template
recurs when it stands in at least ``MIN_TEXTS`` different texts, whatever else they hold; its lines go.  Exact copies
are one text: their lines stay for the near-duplicate operator; near copies are different texts.

Nothing collects a leaf: supports and templates are aggregates over (leaf, place, token), for lines of recurring leaves alone.

Defined results: tokens are separated by ASCII white space and compared exactly; a null text has no lines and stays
null; blank lines and lines of variable tokens alone are never templates and stay; a text whose lines all go becomes
empty; repeated rows count as one text; extra columns ride along; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from grainmine.llm.common import discard, map_batches, materialise
from grainmine.llm.shingles import Powers, mix, word_spans

MIN_TEXTS = 5
LEADING = 2
#: Constant tokens of a generalised template.
MIN_CONSTANT = 5
#: A constant token stands in one of so many texts of its leaf; 0 asks for ``MIN_TEXTS`` alone.
READINGS = (0, 16, 4)
WILD = np.uint64(0)
#: Bytes of texts that are cut into tokens at once.
TOGETHER = 1 << 18


def line_tokens(raw: bytes, powers: Powers) -> tuple[np.ndarray, np.ndarray]:
    """A number for each token, ``WILD`` for the variable ones, and the number of its line."""
    token, begin, end = word_spans(raw, powers)
    if len(token) == 0:
        return token, begin
    data = np.frombuffer(raw + b"  ", np.uint8)
    link = (data[:-2] == 0x3A) & (data[1:-1] == 0x2F) & (data[2:] == 0x2F)
    data = data[:-2]
    marks = np.r_[0, np.cumsum(link | (data == 0x40) | ((data >= 0x30) & (data <= 0x39)))]
    return np.where(marks[end] > marks[begin], WILD, token | np.uint64(1)), np.searchsorted(np.flatnonzero(data == 0x0A), begin)


def leaves(token: np.ndarray, line: np.ndarray, leading: int = LEADING) -> tuple[np.ndarray, ...]:
    """Per line with a constant token: its number, leaf, masked whole, first token and number of tokens."""
    first = np.flatnonzero(np.diff(line, prepend=-1))
    size = np.diff(np.r_[first, len(token)])
    constant = np.add.reduceat((token != WILD).astype(np.int64), first) if len(first) else first
    leaf = mix(size.astype(np.uint64))
    for k in range(leading):
        leaf = mix(leaf * np.uint64(31) + np.where(size > k, token[np.minimum(first + k, len(token) - 1)], WILD) + np.uint64(1))
    place = np.arange(len(token)) - np.repeat(first, size)
    whole = np.bitwise_xor.reduceat(mix(token + mix(place.astype(np.uint64) + np.uint64(1))), first) if len(first) else leaf
    keep = constant > 0
    return line[first][keep], leaf[keep], mix(whole ^ leaf)[keep], first[keep], size[keep]


def groups(values) -> Iterator[list[bytes]]:
    """Texts in runs of some ``TOGETHER`` bytes; a longer text is a run by itself."""
    held, size = [], 0
    for value in values:
        raw = value if isinstance(value, bytes) else value.as_py() or b""
        if held and size + len(raw) > TOGETHER:
            yield held
            held, size = [], 0
        held.append(raw)
        size += len(raw)
    if held:
        yield held


def leaves_of(raws: list[bytes], powers: Powers) -> tuple[int, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Number of texts; then per line the place of its text, its number there, leaf and whole."""
    begins = np.cumsum([0, *(raw.count(b"\n") + 1 for raw in raws)])
    number, leaf, whole, _, _ = leaves(*line_tokens(b"\n".join(raws), powers))
    at = np.searchsorted(begins, number, side="right") - 1
    return len(raws), at, number - begins[at], leaf, whole


def line_leaves(df: DataFrame, text_col: str = "text") -> DataFrame:
    """h and n (hash and length of the text), line, leaf and whole, one row a line."""

    def make():
        powers = Powers()

        def kernel(batch: pa.RecordBatch) -> dict:
            parts = [leaves_of(raws, powers) for raws in groups(batch.column("text"))]
            base = np.cumsum([0, *(p[0] for p in parts)])
            at = pa.array(np.concatenate([base[k] + p[1] for k, p in enumerate(parts)]))
            line, leaf, whole = (np.concatenate([p[j] for p in parts]) for j in (2, 3, 4))
            return {"h": batch.column("h").take(at), "n": batch.column("n").take(at), "line": line.astype(np.int32), "leaf": leaf.view(np.int64), "whole": whole.view(np.int64)}

        return kernel

    text = F.col(f"`{text_col}`").cast("string")
    rows = df.select(text.cast("binary").alias("text"), text_hash(text_col), F.length(text).cast("bigint").alias("n")).where(F.col("text").isNotNull())
    return map_batches(rows, "h bigint, n bigint, line int, leaf bigint, whole bigint", make)


def line_places(df: DataFrame, wanted: DataFrame, text_col: str = "text") -> DataFrame:
    """For every constant token of the wanted lines: h, n, line, leaf, size and place (hash of leaf, place and token)."""

    def make():
        powers = Powers()

        def kernel(batch: pa.RecordBatch) -> dict:
            # the wanted lines alone are looked at again, those of many texts at once
            wanted, held = [], []
            for value, lines in zip(batch.column("text"), batch.column("lines"), strict=True):
                every, own = value.as_py().split(b"\n"), lines.values.to_numpy()
                wanted.append(own)
                held.append(b"\n".join(every[k] for k in own.tolist()))
            numbers, owner = np.concatenate(wanted), np.repeat(np.arange(len(wanted)), [len(w) for w in wanted])
            out, done = [], 0
            for raws in groups(held):
                token, line = line_tokens(b"\n".join(raws), powers)
                number, leaf, _, first, size = leaves(token, line)
                row = np.repeat(done + number, size)  # each line's tokens follow one another
                at = np.repeat(first - np.r_[0, np.cumsum(size)[:-1]], size) + np.arange(int(size.sum()))
                place = (at - np.repeat(first, size)).astype(np.uint64)
                key = mix(mix(np.repeat(leaf, size) + place) ^ token[at])
                keep = token[at] != WILD
                out.append((owner[row][keep], numbers[row][keep], np.repeat(leaf, size)[keep], np.repeat(size, size)[keep], key[keep]))
                done += sum(raw.count(b"\n") + 1 for raw in raws)
            at, line, leaf, size, key = (np.concatenate(x) for x in zip(*out, strict=True))
            at = pa.array(at.astype(np.int64))
            return {"h": batch.column("h").take(at), "n": batch.column("n").take(at), "line": line.astype(np.int32), "leaf": leaf.view(np.int64), "size": size.astype(np.int32), "place": key.view(np.int64)}

        return kernel

    text = F.col(f"`{text_col}`").cast("string")
    rows = df.select(text.cast("binary").alias("text"), text_hash(text_col), F.length(text).cast("bigint").alias("n")).where(F.col("text").isNotNull())
    by_text = wanted.groupBy("h", "n").agg(F.collect_list("line").alias("lines"))
    return map_batches(rows.join(by_text, ["h", "n"]).select("h", "n", "text", "lines"), "h bigint, n bigint, line int, leaf bigint, size int, place bigint", make)


def text_hash(text_col: str) -> Column:
    return F.xxhash64(F.col(text_col).cast("string")).alias("h")


def recurring(rows: DataFrame, key: str, min_texts: int) -> DataFrame:
    """``key`` and texts of the values that stand in so many different texts; counts cover all rows, the rare ones leave first."""
    # a table of its own, so that the join stands alone in its stage and a hot template's rows can be split
    often = materialise(rows.groupBy(key).agg(F.count("*").alias("places")).where(F.col("places") >= min_texts).select(key))
    texts = rows.join(often, key, "left_semi").select(key, "h", "n").distinct()
    return texts.groupBy(key).agg(F.count("*").alias("texts")).where(F.col("texts") >= min_texts)


def generalised(places: DataFrame, leaf_texts: DataFrame, min_texts: int) -> DataFrame:
    """h, n, line and template, for each reading of each line that keeps enough constants."""
    constant = materialise(recurring(places, "place", min_texts).select("place", F.col("texts").alias("held")))
    rows = places.select("h", "n", "line", "leaf", "size", "place").distinct().join(constant, "place").join(leaf_texts, "leaf")
    sums = []
    for k, share in enumerate(READINGS):
        stands = F.col("held") * share >= F.col("texts") if share else F.lit(True)
        sums += [F.bit_xor(F.when(stands, F.xxhash64("place"))).alias(f"t{k}"), F.count(F.when(stands, 1)).alias(f"c{k}")]
    lines = rows.groupBy("h", "n", "line", "leaf", "size").agg(*sums)
    fits = lambda k: (F.col(f"c{k}") * 3 >= F.col("size") * 2) & (F.col(f"c{k}") >= MIN_CONSTANT)
    read = F.array_distinct(F.array_compact(F.array(*(F.when(fits(k), F.xxhash64("leaf", f"t{k}")) for k in range(len(READINGS))))))
    return lines.select("h", "n", "line", F.explode(read).alias("template"))


def dropped_lines(df: DataFrame, text_col: str = "text", min_texts: int = MIN_TEXTS) -> DataFrame:
    """h, n and the sorted numbers of the lines that go, for each text that has any."""
    rows = materialise(line_leaves(df, text_col))
    leaf_texts = materialise(recurring(rows, "leaf", min_texts))
    # tables of their own, so that each join stands alone in its stage and a hot leaf's rows can be split
    met = materialise(rows.join(leaf_texts.select("leaf"), "leaf", "left_semi").distinct())
    discard(rows)
    whole = met.join(materialise(recurring(met, "whole", min_texts).select("whole")), "whole", "left_semi").select("h", "n", "line")
    read = materialise(generalised(materialise(line_places(df, met, text_col)), leaf_texts, min_texts))
    similar = read.join(materialise(recurring(read, "template", min_texts).select("template")), "template", "left_semi").select("h", "n", "line")
    return whole.union(similar).groupBy("h", "n").agg(F.array_sort(F.collect_set("line")).alias("gone"))


def drop_recurring_lines(df: DataFrame, text_col: str = "text", min_texts: int = MIN_TEXTS) -> DataFrame:
    """``df`` with the lines dropped from its text, and ld_lines and ld_dropped beside it."""
    # written first: the join with the texts then stands alone, and a text of very many copies can be split
    # (a merge join at every size: the table grows with the corpus, so a broadcast would only suit small ones)
    gone = materialise(dropped_lines(df, text_col, min_texts)).select(F.col("h").alias("ld_h"), F.col("n").alias("ld_n"), F.col("gone").alias("ld_gone")).hint("merge")
    text = F.col(f"`{text_col}`").cast("string")
    rows = df.withColumn("ld_text", F.xxhash64(text)).withColumn("ld_length", F.length(text).cast("bigint"))
    rows = rows.join(gone, (F.col("ld_text") == F.col("ld_h")) & (F.col("ld_length") == F.col("ld_n")), "left")
    lines = F.split(text, "\n", -1)
    kept = F.array_join(F.filter(lines, lambda _, i: ~F.array_contains("ld_gone", i)), "\n")
    rows = rows.withColumn("ld_lines", F.when(text.isNull(), 0).otherwise(F.size(lines)).cast("bigint"))
    rows = rows.withColumn("ld_dropped", F.when(F.col("ld_gone").isNull(), 0).otherwise(F.size("ld_gone")).cast("bigint"))
    rows = rows.withColumn(text_col, F.when(F.col("ld_gone").isNull(), text).otherwise(kept))
    return rows.select(*(F.col(f"`{c}`") for c in df.columns), "ld_lines", "ld_dropped")
