"""Lexical retrieval packing: a sharded BM25 inverted index fills each seed document's window with its unused neighbours.

Documents are tokenised once and kept in the shared folder as packed ids.  Document frequencies of all tokens are
counted over all documents (bounded by the vocabulary) and sent to the shards.  Every document is routed by a few
of its terms, drawn alike in all documents with odds that follow their BM25 weight; so lexical neighbours from
anywhere in the corpus stand side by side in one order, which is cut into shards of about ``SHARD_WINDOWS`` windows
of tokens.  A shard indexes its documents and packs them.  Whole windows of long documents
stand alone; the tails are packed: a seed, then its best unused neighbours that fit, then as much of the best one
left as fills the window.  What remains of a shard at the end is cut to lengths that are powers of two, which need
no padding.

Defined results: a null text counts as empty; an empty text is its closing id alone; repeated rows are packed one
by one; extra columns are ignored; an empty table gives no pieces.
"""

from __future__ import annotations

import os
import re
import sys
import types
import unicodedata
import zlib
from array import array
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from grainmine.llm.common import WORKER_STORE, map_batches, materialise

WINDOW = 2048
SHARD_WINDOWS = 512
CLOSING_ID = 1
K1, B = 1.2, 0.75
#: Terms that a document's place in the order is made of, and documents a shard whose places set the cuts.
PATH = 3
CUT_DOCS = 64
#: Words held by a worker's cache before it starts anew: bounds its memory, not the result.
CACHE_WORDS = 800_000
#: Texts with anything beyond Latin letters, or with what may spell a special token, go through the whole tokenizer.
#: Three Latin capitals have their small forms outside that range.
BEYOND = re.compile("[^\x00-\u024f]|[\u0130\u023a\u023e]|<\\|")


def vocabulary(name: str = "word_bpe_49k.json") -> str:
    from grainmine import _tokenizer_assets

    return _tokenizer_assets.path(name)


def _latin_pieces() -> re.Pattern:
    """The vocabulary's own split into contractions, letters, single numbers and other signs, for characters up to U+024F."""
    kinds: dict[str, list[str]] = {"L": [], "N": []}
    for c in map(chr, range(0x250)):
        kinds.setdefault(unicodedata.category(c)[0], []).append(re.escape(c))
    letters, numbers = "".join(kinds["L"]), "".join(kinds["N"])
    spaces = "".join(map(re.escape, "\t\n\x0b\x0c\r \x85\xa0"))
    return re.compile(f"'s|'t|'re|'ve|'m|'ll|'d|[{letters}]+|[{numbers}]|[^{spaces}{letters}{numbers}]+")


def _byte_signs() -> dict[int, str]:
    """Byte-level vocabularies write printable bytes as themselves and the others from U+0100 on, in order."""
    plain = {*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)}
    rest = [b for b in range(256) if b not in plain]
    return {b: chr(b) for b in plain} | {b: chr(0x100 + i) for i, b in enumerate(rest)}


class WordTokenizer(dict):
    """Ids of whole texts by a word-wise byte-level BPE.

    Latin text is lowered and split here, and each distinct piece goes through the vocabulary's merges once; the
    dictionary keeps its packed ids.  Any other text goes through the tokenizer itself.
    """

    def __init__(self, path: str) -> None:
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.merges, self.signs, self.pieces = self.tokenizer.model, _byte_signs(), _latin_pieces()
        self.merges._resize_cache(0)  # this dictionary is the cache

    def __missing__(self, piece: str) -> bytes:
        self[piece] = ids = array("H", [t.id for t in self.merges.tokenize(piece.encode().decode("latin-1").translate(self.signs))]).tobytes()
        return ids

    def encode(self, text: str) -> bytes:
        """Packed unsigned 16-bit ids."""
        if BEYOND.search(text):
            return array("H", self.tokenizer.encode(text, add_special_tokens=False).ids).tobytes()
        return b"".join(map(self.__getitem__, self.pieces.findall(text.lower())))

    @classmethod
    def of_worker(cls, path: str) -> WordTokenizer:
        """The one of this worker process, which serves many tasks."""
        store = sys.modules.setdefault(WORKER_STORE, types.ModuleType(WORKER_STORE)).__dict__
        if path not in store or len(store[path]) > CACHE_WORDS:
            store[path] = cls(path)
        return store[path]


def tokenise(df: DataFrame, path: str | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, place (row within its task, for an even deal), ids (packed 16-bit, closing id last)."""
    path = path or vocabulary()

    def make():
        seen, closing = [0], array("H", [CLOSING_ID]).tobytes()

        def kernel(batch: pa.RecordBatch) -> dict:
            tool = WordTokenizer.of_worker(path)
            ids = [tool.encode(v.as_py() or "") + closing for v in batch.column(1)]
            seen[0] += len(ids)
            return {"doc_id": batch.column(0), "place": np.arange(seen[0] - len(ids), seen[0]), "ids": ids}

        return kernel

    rows = df.select(F.col(id_col).cast("bigint").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    return map_batches(rows, "doc_id bigint, place bigint, ids binary", make, keep_store=True)


def token_frequencies(tokens: DataFrame) -> DataFrame:
    """(token, docs, n_ids of all documents as token -1, documents as -2); each task adds up its own documents first."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sys.modules.pop(WORKER_STORE, None)
        docs, ids_seen, rows = np.zeros(65536, np.int64), 0, 0
        for batch in batches:
            for lo in range(0, batch.num_rows, 256):
                texts = [np.frombuffer(v.as_py(), "<u2") for v in batch.column(0).slice(lo, 256)]
                sizes = [len(t) for t in texts]
                keys = np.sort(np.concatenate(texts) | np.repeat(np.arange(len(texts), dtype=np.uint32) << np.uint32(16), sizes))
                own = keys[np.r_[True, keys[1:] != keys[:-1]]] & 0xFFFF
                docs += np.bincount(own, minlength=65536)
                ids_seen += sum(sizes)
                rows += len(texts)
        found = np.flatnonzero(docs)
        yield pa.RecordBatch.from_pydict({"token": np.r_[found, -1, -2].astype(np.int64), "docs": np.r_[docs[found], ids_seen, rows]})

    return tokens.select("ids").mapInArrow(run, "token bigint, docs bigint").groupBy("token").agg(F.sum("docs").alias("docs"))


def bm25(n: np.ndarray, length: np.ndarray | int, mean_length: float) -> np.ndarray:
    """What a match adds to the score of a document that holds the term n times, but for the term's idf."""
    return n * (K1 + 1) / (n + K1 * (1 - B + B * length / mean_length))


def terms_of(texts: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(text, term, count) of the distinct terms of at most 65,536 texts, in order."""
    sizes = [len(t) for t in texts]
    keys = np.sort(np.concatenate(texts) | np.repeat(np.arange(len(texts), dtype=np.uint32) << np.uint32(16), sizes))
    first = np.flatnonzero(np.r_[True, keys[1:] != keys[:-1]])
    return (keys[first] >> 16).astype(np.int64), (keys[first] & 0xFFFF).astype(np.int64), np.diff(np.r_[first, len(keys)])


def places(docs: list[np.ndarray], salt: np.ndarray, idf: np.ndarray, seen: np.ndarray, mean_length: float) -> np.ndarray:
    """Places of documents in one order: the first terms of a race that heavier terms win more often, and a hash for ties.

    A term's luck is the same in every document, so two documents begin with one term about as often as their weights agree.
    """
    useful = (idf > 0) & (seen > 1)  # a term of one document alone meets no other
    luck = -np.log(np.random.default_rng(7).random(len(idf))) / np.where(useful, idf, 1)
    out = np.zeros(len(docs), np.int64)
    for lo in range(0, len(docs), 256):
        texts = docs[lo : lo + 256]
        owner, term, n = terms_of(texts)
        lengths = np.array([len(t) for t in texts])
        time = np.where(useful[term], luck[term] / bm25(n, lengths[owner], mean_length), np.inf)
        begin = np.searchsorted(owner, np.arange(len(texts)))  # no text is empty: each holds its closing id
        for _ in range(PATH):
            least = np.minimum.reduceat(time, begin)
            at = np.flatnonzero((time == least[owner]) & (time < np.inf))
            at = at[np.r_[True, owner[at][1:] != owner[at][:-1]]] if len(at) else at
            out[lo : lo + 256] <<= 16
            out[lo + owner[at]] |= term[at]
            time[at] = np.inf
    return out << 15 | (salt & 0x7FFF)


def cuts(at: np.ndarray, sizes: np.ndarray, shards: int) -> np.ndarray:
    """The places that part documents of about equal total size."""
    order = np.argsort(at, kind="stable")
    held = np.cumsum(sizes[order])
    return at[order][np.searchsorted(held, held[-1] * np.arange(1, shards) / shards)] if len(held) else at


class Index:
    """BM25 postings of one shard: by term, the documents that hold it and what a match adds to their score."""

    def __init__(self, docs: list[np.ndarray], idf: np.ndarray, mean_length: float) -> None:
        self.terms, owners, terms, weights = [], [], [], []
        for lo in range(0, len(docs), 256):
            texts = docs[lo : lo + 256]
            owner, t, n = terms_of(texts)
            useful = idf[t] > 0  # a term of half of all documents or more adds nothing
            owner, t, n = owner[useful], t[useful], n[useful].astype(np.float64)
            self.terms += np.split(t, np.searchsorted(owner, np.arange(1, len(texts))))
            lengths = np.array([len(ids) for ids in texts])
            owners.append(owner + lo)
            terms.append(t)
            weights.append(idf[t] * bm25(n, lengths[owner], mean_length))
        self.n = len(docs)
        term = np.concatenate(terms) if terms else np.zeros(0, np.int64)
        order = np.argsort(term, kind="stable")
        self.owner = np.concatenate(owners)[order] if owners else order
        self.weight = np.concatenate(weights)[order] if weights else np.zeros(0)
        self.first = np.searchsorted(term[order], np.arange(len(idf) + 1))

    def scores(self, i: int) -> np.ndarray:
        t = self.terms[i]
        begin, size = self.first[t], self.first[t + 1] - self.first[t]
        total = int(size.sum())
        if total == 0:
            return np.zeros(self.n)
        at = np.repeat(begin - np.r_[0, np.cumsum(size)[:-1]], size) + np.arange(total)
        return np.bincount(self.owner[at], self.weight[at], self.n)


def pack_shard(lengths: list[int], ranked: Callable[[int], np.ndarray], window: int = WINDOW) -> Iterator[list[tuple[int, int, int]]]:
    """Sequences of (document, start, length): every id once, every sequence full but for powers of two at the end.

    ``ranked(i)`` scores all documents as neighbours of document i.
    """
    begin = np.array([n - n % window for n in lengths], np.int64)
    left = np.array(lengths, np.int64) - begin
    for i, whole in enumerate(begin):
        for s in range(0, int(whole), window):
            yield [(i, s, window)]
    pending = int(left.sum())
    rest: list[tuple[int, int, int]] = []
    seed = 0
    while pending >= window:
        while left[seed] == 0:
            seed += 1
        row, space = [(seed, int(begin[seed]), int(left[seed]))], window - int(left[seed])
        left[seed] = 0
        if space:
            scores = ranked(seed)
            order = np.argsort(-scores, kind="stable")
            order = order[left[order] > 0]
            sizes = left[order]
            at = 0
            while space:
                fit = np.flatnonzero(sizes[at:] <= space)
                if len(fit) == 0:
                    break
                at += int(fit[0])
                j = int(order[at])
                row.append((j, int(begin[j]), int(left[j])))
                space -= int(left[j])
                left[j] = 0
                at += 1
            if space:  # the best one left is cut to fill the window
                j = int(order[left[order] > 0][0])
                row.append((j, int(begin[j]), space))
                begin[j] += space
                left[j] -= space
        pending -= window
        yield row
    rest = [(int(i), int(begin[i]), int(left[i])) for i in np.flatnonzero(left)]
    while pending:
        room = 1 << (pending.bit_length() - 1)
        pending -= room
        row = []
        while room:
            i, s, n = rest[0]
            take = min(n, room)
            row.append((i, s, take))
            rest[0] = (i, s + take, n - take)
            if take == n:
                rest.pop(0)
            room -= take
        yield row


def deal(tokens: DataFrame, shards: int, n_docs: int, idf: np.ndarray, seen: np.ndarray, mean_length: float) -> DataFrame:
    """``tokens`` with the shard that each document is routed to; lexical neighbours share one."""
    if shards == 1:
        return tokens.withColumn("shard", F.lit(0).cast("bigint"))

    def routed(batch: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray]:
        docs = [np.frombuffer(v.as_py(), "<u2") for v in batch.column("ids")]
        return places(docs, np.asarray(batch.column("salt")), idf, seen, mean_length), np.array([len(d) for d in docs])

    salted = tokens.withColumn("salt", F.xxhash64("doc_id", "place"))
    # a sample says where to cut (CUT_DOCS rows a shard reach the driver); the routing itself reads every document
    drawn = F.pmod("salt", F.lit(1 << 20)) < F.lit(-(-(CUT_DOCS * shards << 20) // n_docs))
    sample = map_batches(salted.where(drawn).select("ids", "salt"), "at bigint, size bigint", lambda: lambda b: dict(zip(("at", "size"), routed(b), strict=True))).toPandas()
    ends = cuts(sample["at"].to_numpy(), sample["size"].to_numpy(), shards)

    def make():
        return lambda b: {n: b.column(n) for n in ("doc_id", "place", "ids")} | {"shard": np.searchsorted(ends, routed(b)[0])}

    return map_batches(salted, "doc_id bigint, place bigint, ids binary, shard bigint", make)


PIECES = "doc_id bigint, start bigint, length bigint, ids_crc32 bigint, doc_tokens bigint, sequence_id bigint, offset bigint"


def pack_documents(df: DataFrame, path: str | None = None, window: int = WINDOW, shard_windows: int = SHARD_WINDOWS, with_ids: bool = False) -> DataFrame:
    """Pieces of all documents; ``with_ids`` adds the piece's ids as packed 16-bit numbers."""
    tokens = materialise(tokenise(df, path))
    counts = {r["token"]: r["docs"] for r in token_frequencies(tokens).collect()}  # at most one row a vocabulary entry
    n_ids, n_docs = counts.pop(-1, 0), counts.pop(-2, 0)
    shards = max(1, -(-n_ids // (window * shard_windows)))
    seen = np.zeros(65536)
    seen[list(counts)] = list(counts.values())
    idf = np.where(seen > 0, np.maximum(np.log((n_docs - seen + 0.5) / (seen + 0.5)), 0), 0)
    mean_length = n_ids / max(n_docs, 1)
    schema = PIECES + (", ids binary" if with_ids else "")

    def pack(key: tuple, group: pa.Table) -> pa.Table:
        group = group.sort_by([("doc_id", "ascending"), ("place", "ascending")])
        names = group.column("doc_id").to_pylist()
        docs = [np.frombuffer(v.as_py(), "<u2") for v in group.column("ids")]
        index = Index(docs, idf, mean_length)
        base = key[0].as_py() << 32
        rows: list[tuple] = []
        for k, pieces in enumerate(pack_shard([len(d) for d in docs], index.scores, window)):
            offset = 0
            for i, start, n in pieces:
                ids = docs[i][start : start + n]
                crc = zlib.crc32(ids.astype("<u4").tobytes())
                rows.append((names[i], start, n, crc, len(docs[i]), base + k, offset, *([ids.tobytes()] if with_ids else [])))
                offset += n
        fields = [f.strip().split() for f in schema.split(",")]
        kinds = {"bigint": pa.int64(), "binary": pa.binary()}
        return pa.table({f: pa.array(c, kinds[t]) for (f, t), c in zip(fields, zip(*rows, strict=True), strict=True)})

    return deal(tokens, shards, n_docs, idf, seen, mean_length).groupBy("shard").applyInArrow(pack, schema)
