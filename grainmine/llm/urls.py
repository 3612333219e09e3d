"""URL filter: host and path rules, then a weighted vocabulary matched by Aho-Corasick with boundary checks.

Defined results: a null url, or one without ``://``, has empty host and path, fits no rule and is judged on
its text by the vocabulary (null: allow).
"""

from __future__ import annotations

import ahocorasick
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from grainmine.llm.common import ascii_lower, map_batches

#: Fixed values: (verdict, host, path).
RULES = (("allow", "com", "/"), ("block", "example.com", "/en/"), ("allow", "www.example.com", "/en/"), ("block", "net", "/es/"), ("block", "net", "/fr/"))
#: One of these rejects a url.
STRICT = ("casino", "porn", "xxx", "viagra", "warez", "malware", "phishing", "escort", "gambling", "hentai")
#: Several distinct ones of these reject a url.
SOFT = ("ads", "track", "spam", "farm", "win", "free", "click", "bet", "poker", "loan", "pills", "sex", "adult", "download", "crack", "banner", "popup", "affiliate", "promo", "prize")
SOFT_NEEDED = 2
HOST_PATH = r"(?s)^.*?://([^/?#]*)([^?#]*)"


def rule_fits(host: Column, path: Column, rule: tuple[str, str, str]) -> Column:
    _, name, start = rule
    return ((host == name) | host.endswith(f".{name}")) & path.startswith(start)


def with_rules(df: DataFrame, url_col: str = "url", rules=RULES) -> DataFrame:
    """Add host, path, the longest fitting rule (``host/path`` as text) and its verdict; JVM functions only."""
    url = F.coalesce(F.col(url_col).cast("string"), F.lit(""))
    df = df.withColumn("host", ascii_lower(F.regexp_extract(url, HOST_PATH, 1))).withColumn("path", F.regexp_extract(url, HOST_PATH, 2))
    longest_first = sorted(rules, key=lambda r: -len(r[1] + r[2]))
    host, path = F.col("host"), F.col("path")
    fits = lambda value: F.coalesce(*(F.when(rule_fits(host, path, r), F.lit(value(r))) for r in longest_first))
    return df.withColumn("rule", fits(lambda r: r[1] + r[2])).withColumn("rule_verdict", fits(lambda r: r[0]))


def count_terms(text: str, terms: ahocorasick.Automaton) -> tuple[set[str], set[str], int]:
    """Distinct strict and soft terms that stand between non-alphanumerics, and the weight of all their places."""
    strict, soft, weight = set(), set(), 0
    for end, (term, is_strict) in terms.iter(text):
        start = end - len(term) + 1
        before, after = text[start - 1 : start], text[end + 1 : end + 2]
        if any(c.isascii() and c.isalnum() for c in before + after):
            continue
        (strict if is_strict else soft).add(term)
        weight += 10 if is_strict else 1
    return strict, soft, weight


def score_urls(df: DataFrame, strict=STRICT, soft=SOFT, soft_needed: int = SOFT_NEEDED) -> DataFrame:
    """Rows with page_id, url, host, path, rule and rule_verdict get n_strict, n_soft, weight and the final verdict."""

    def make():
        terms = ahocorasick.Automaton()
        for words, is_strict in ((soft, False), (strict, True)):
            for w in words:
                terms.add_word(w, (w, is_strict))
        terms.make_automaton()

        def kernel(batch: pa.RecordBatch) -> dict:
            out = {f: batch.column(f) for f in ("page_id", "url", "host", "path", "rule", "rule_verdict")}
            found = [count_terms(u.as_py() or "", terms) for u in batch.column("folded")]
            out["n_strict"] = [len(s) for s, _, _ in found]
            out["n_soft"] = [len(s) for _, s, _ in found]
            out["weight"] = [w for _, _, w in found]
            return out

        return kernel

    rows = df.select(F.col("page_id").cast("bigint").alias("page_id"), F.col("url").cast("string").alias("url"), "host", "path", "rule", "rule_verdict", ascii_lower(F.col("url").cast("string")).alias("folded"))
    scored = map_batches(rows, "page_id bigint, url string, host string, path string, rule string, rule_verdict string, n_strict bigint, n_soft bigint, weight bigint", make)
    judged = F.when((F.col("n_strict") >= 1) | (F.col("n_soft") >= soft_needed), "block").otherwise("allow")
    return scored.withColumn("verdict", F.coalesce("rule_verdict", judged))


def filter_urls(df: DataFrame, rules=RULES) -> DataFrame:
    return score_urls(with_rules(df, "url", rules))


def oracle() -> str:
    """The same judgement in SQL, for the check against the other engine."""
    fold = "translate(coalesce(url, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
    hit = lambda t: f"CAST(regexp_matches({fold}, '(^|[^a-z0-9]){t}([^a-z0-9]|$)') AS INT)"
    cases = {k: " ".join(f"WHEN (host = '{h}' OR ends_with(host, '.{h}')) AND starts_with(path, '{p}') THEN '{h + p if k == 'rule' else v}'" for v, h, p in sorted(RULES, key=lambda r: -len(r[1] + r[2]))) for k in ("rule", "verdict")}
    return f"""
WITH parts AS (
  SELECT page_id,
    translate(regexp_extract(coalesce(url, ''), '{HOST_PATH}', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
    regexp_extract(coalesce(url, ''), '{HOST_PATH}', 2) AS path,
    {" + ".join(map(hit, STRICT))} AS n_strict, {" + ".join(map(hit, SOFT))} AS n_soft
  FROM pages)
SELECT page_id, host, path, CASE {cases["rule"]} END AS rule,
  coalesce(CASE {cases["verdict"]} END, CASE WHEN n_strict >= 1 OR n_soft >= {SOFT_NEEDED} THEN 'block' ELSE 'allow' END) AS verdict
FROM parts"""
