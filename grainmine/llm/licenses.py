"""License scan: Aho-Corasick over normalised words, shunting-yard over licence expressions.

Defined results: a null text counts as empty; an empty text has no words, no hits and score 0; a null id stays null;
phrases that overlap or hold one another all count, each at its own start; tags count in any case; texts are scanned
whole at any length; repeated rows are scanned one by one; extra columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import ahocorasick
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from grainmine.llm.common import map_batches

#: The base phrases of the contract and their labels.
BASE = {"mit license": "mit", "apache license": "apache", "general public license": "gpl"}
#: Further notice phrases and their labels.
NOTICES = {
    "all rights reserved": "proprietary",
    "cc by": "cc-by",
    "cc by nc": "cc-by-nc",
    "cc by sa": "cc-by-sa",
    "cc0": "cc0",
    "creative commons": "creative-commons",
    "bsd license": "bsd",
    "mozilla public license": "mpl",
    "lesser general public license": "lgpl",
    "affero general public license": "agpl",
    "boost software license": "bsl",
    "isc license": "isc",
    "public domain": "public-domain",
    "permission is hereby granted free of charge": "mit",
    "redistribution and use in source and binary forms": "bsd",
}
#: Identifier tags that a licence expression follows.
TAGS = ("spdx-license-identifier:", "license-expression:")
#: Restrictiveness of an identifier, by its first matching prefix; unknown ones count 2.
STRICTNESS = (("agpl", 4), ("lgpl", 2), ("gpl", 3), ("mpl", 2), ("cc-by-nc", 4), ("cc-by-sa", 3), ("mit", 1), ("apache", 1), ("bsd", 1), ("isc", 1), ("cc0", 0), ("unlicense", 0), ("0bsd", 0), ("bsl", 1), ("cc-by", 1))
CLASSES = ("public-domain", "permissive", "weak-copyleft", "copyleft", "restricted")

SEPARATORS = bytes([*range(0x30), *range(0x3A, 0x61), *range(0x7B, 0x80)])
_TABLE = bytearray(range(256))
for _c in SEPARATORS:
    _TABLE[_c] = 0x20
for _c in range(0x41, 0x5B):
    _TABLE[_c] = _c + 0x20
TABLE = bytes(_TABLE)
LOWER = bytes(c + 0x20 if 0x41 <= c <= 0x5A else c for c in range(256))
TOKEN = re.compile(r"[()]|[A-Za-z0-9][A-Za-z0-9.+:\-]*")
RANK = {"or": 1, "and": 2, "with": 3}


def to_postfix(expression: str) -> list[str] | None:
    """Operators to the back by precedence (with, and, or); None when the expression is malformed."""
    out: list[str] = []
    held: list[str] = []
    operand_next = True
    for token in TOKEN.findall(expression):
        low = token.lower()
        if low == "(":
            if not operand_next:
                return None
            held.append(low)
        elif low == ")":
            while held and held[-1] != "(":
                out.append(held.pop())
            if operand_next or not held:
                return None
            held.pop()
        elif low in RANK:
            if operand_next:
                return None
            while held and held[-1] != "(" and RANK[held[-1]] >= RANK[low]:
                out.append(held.pop())
            held.append(low)
            operand_next = True
        else:
            if not operand_next:
                return None
            out.append(low)
            operand_next = False
    if operand_next or "(" in held:
        return None
    return out + held[::-1]


def evaluate(expression: str) -> tuple[list[str], str] | None:
    """Identifiers and the class of an expression: ``or`` lets the reader choose, ``and`` binds to both, ``with`` relaxes by one."""
    postfix = to_postfix(expression)
    if not postfix:
        return None
    stack: list[tuple[int, frozenset]] = []
    for token in postfix:
        if token not in RANK:
            stack.append((next((s for p, s in STRICTNESS if token.startswith(p)), 2), frozenset([token])))
            continue
        (b, right), (a, left) = stack.pop(), stack.pop()
        if token == "with":
            stack.append((max(a - 1, 1) if a > 1 else a, left))
        else:
            stack.append((min(a, b) if token == "or" else max(a, b), left | right))
    strictness, names = stack[0]
    return sorted(names), CLASSES[strictness]


def leading_expression(line: str) -> str:
    """The longest well-formed expression that a line starts with."""
    tokens = TOKEN.findall(line)
    best, depth, operand_next = 0, 0, True
    for i, token in enumerate(tokens):
        low = token.lower()
        if low == "(" and operand_next:
            depth += 1
        elif low == ")" and not operand_next and depth:
            depth -= 1
        elif low in RANK and not operand_next:
            operand_next = True
        elif low not in RANK and low not in "()" and operand_next:
            operand_next = False
        else:
            break
        if depth == 0 and not operand_next:
            best = i + 1
    return " ".join(tokens[:best])


def automaton(keys: dict) -> ahocorasick.Automaton:
    built = ahocorasick.Automaton()
    for key, value in keys.items():
        built.add_word(key, value)
    built.make_automaton()
    return built


class Scanner:
    def __init__(self, phrases: dict[str, str] | None = None) -> None:
        table: dict[str, list] = {}
        for source, kind in ((BASE, "base"), (NOTICES if phrases is None else phrases, "notice")):
            for phrase, label in source.items():
                table.setdefault(phrase, []).append((kind, label, phrase.count(" ") + 1))
        spaced = {f" {p.encode().decode('latin-1')} ": (p, v) for p, v in table.items()}
        self.words = automaton(spaced)
        self.tags = automaton({t: len(t) for t in TAGS})
        self.tag_bytes = [t.encode() for t in TAGS]

    def scan(self, raw: bytes) -> tuple[int, list[dict]]:
        words = raw.translate(TABLE).split()
        # latin-1 keeps one character a byte: no decoding cost, and UTF-8 bytes of a word stay together
        flat = (b" " + b" ".join(words) + b" ").decode("latin-1")
        hits, seen, at = [], 0, 0
        # by start: a longer phrase may end with a shorter one, and the count of words only goes forward
        for start, phrase, rows in sorted((end - len(v[0]) - 1, *v) for end, v in self.words.iter(flat)):
            seen, at = seen + flat.count(" ", at, start), start
            hits += [{"kind": kind, "label": label, "first_word": seen, "n_words": n, "expression": None} for kind, label, n in rows]
        low = raw.translate(LOWER)
        if any(t in low for t in self.tag_bytes):
            hits += self.expressions(raw, low.decode("latin-1"))
        return len(words), hits

    def expressions(self, raw: bytes, low: str) -> Iterator[dict]:
        for end, _ in self.tags.iter(low):
            stop = low.find("\n", end)
            line = low[end + 1 : stop if stop >= 0 else len(low)]
            text = leading_expression(line)
            found = evaluate(text) if text else None
            if not found:
                continue
            names, kind = found
            before = len(raw[: end + 1].translate(TABLE).split())
            n = len(text.encode("latin-1").translate(TABLE).split())
            for label in [*names, kind]:
                yield {"kind": "expression", "label": label, "first_word": before, "n_words": n, "expression": text.encode("latin-1").decode("utf-8", "replace")}


HITS = "array<struct<kind:string,label:string,first_word:bigint,n_words:bigint,expression:string>>"


def scan_licenses(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", phrases: dict[str, str] | None = None) -> DataFrame:
    """Rows of ``id_col``, ``n_words`` and ``hits`` (kind, label, first word, number of words, expression)."""

    def make():
        scanner = Scanner(phrases)

        def kernel(batch: pa.RecordBatch) -> dict:
            counts, hits = [], []
            for value in batch.column(1):
                n, found = scanner.scan(value.as_py() or b"")
                counts.append(n)
                hits.append(found)
            return {"doc_id": batch.column(0), "n_words": counts, "hits": hits}

        return kernel

    rows = df.select(F.col(id_col).cast("bigint").alias("doc_id"), F.col(text_col).cast("binary").alias("text"))
    return map_batches(rows, f"doc_id bigint, n_words bigint, hits {HITS}", make)


def joined(labels: Column) -> Column:
    return F.array_join(F.array_sort(F.array_distinct(labels)), ",")


def digest(scanned: DataFrame) -> DataFrame:
    """The contract's columns.  Score: 1 - 2^-(base places + distinct other labels), so 0 without hits."""
    base = F.filter("hits", lambda h: h["kind"] == "base")
    other = F.array_distinct(F.transform(F.filter("hits", lambda h: h["kind"] != "base"), lambda h: h["label"]))
    starts = F.transform(base, lambda h: h["first_word"])
    evidence = F.size(base) + F.size(other)
    return scanned.select(
        "doc_id",
        "n_words",
        F.size(base).cast("bigint").alias("n_base"),
        F.array_min(starts).alias("first_word"),
        F.array_max(starts).alias("last_word"),
        joined(F.transform(base, lambda h: h["label"])).alias("base_labels"),
        joined(F.transform("hits", lambda h: h["label"])).alias("labels"),
        (1 - F.pow(F.lit(2.0), -evidence)).alias("score"),
    )
