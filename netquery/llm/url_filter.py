"""URL filter: site rules first, then a weighted vocabulary matched by one Aho-Corasick pass.

``judge_urls`` returns the input's ``page_id`` and ``url`` with host, path, the longest site rule that fits and a
verdict.  Where no rule fits, the vocabulary decides: every term has a weight, a term as heavy as ``needed`` is strict
and blocks alone, softer ones block when the weights of the different ones found add up to it.  A term counts where no
ASCII letter or digit touches it on either side.  ``read_vocabulary`` takes the terms from a table.

Defined cases: a url that is null or has no ``://`` has an empty host and path, no rule, and is judged by its text
alone (null: allow); repeated rows are judged each; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import ahocorasick
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: (verdict, host, path) of the site rules
RULES = (
    ("allow", "com", "/"),
    ("block", "example.com", "/en/"),
    ("allow", "www.example.com", "/en/"),
    ("block", "net", "/es/"),
    ("block", "net", "/fr/"),
)
#: one of these is enough
STRICT = ("casino", "porn", "xxx", "adult", "viagra", "pills", "spam")
#: several different ones are needed
SOFT = ("cheap", "free", "bets", "bet", "win", "ads", "track", "farm", "sex", "cams", "loan", "poker", "ref", "utm_source")


#: weight of each term; with two needed, these are the strict and the soft ones
WEIGHTS = {**dict.fromkeys(SOFT, 1.0), **dict.fromkeys(STRICT, 2.0)}
#: terms that are sent to every task
MOST_TERMS = 1_000_000


def read_vocabulary(table: DataFrame) -> dict[str, float]:
    """The weights of a table (term, weight); repeated terms count with their largest weight, null and empty ones not."""
    rows = table.filter("term is not null and term <> '' and weight is not null").groupBy(F.lower("term").alias("term")).agg(F.max("weight").cast("double").alias("weight"))
    if (size := rows.count()) > MOST_TERMS:
        raise ValueError(f"{size} terms; at most {MOST_TERMS}")
    return {r["term"]: r["weight"] for r in rows.toLocalIterator()}


def vocabulary(weights: dict[str, float]) -> ahocorasick.Automaton:
    """Terms in lower case."""
    trie = ahocorasick.Automaton()
    for term in weights:
        if term:
            trie.add_word(term.lower(), term.lower())
    trie.make_automaton()
    return trie


def _word(ch: str) -> bool:
    return ch.isascii() and ch.isalnum()


def found_terms(trie: ahocorasick.Automaton, url: str | None) -> list[str]:
    """The terms of a url, as often as they stand there between boundaries."""
    if not url or trie.kind != ahocorasick.AHOCORASICK:
        return []
    text = url.lower()
    clear = lambda i: not 0 <= i < len(text) or not _word(text[i])
    return [term for end, term in trie.iter(text) if clear(end - len(term)) and clear(end + 1)]


def weigh(terms: list[str], weights: dict[str, float], needed: float) -> tuple[int, int, float]:
    """Strict hits, different soft terms, and the weight of all different terms."""
    different = set(terms)
    return sum(weights[t] >= needed for t in terms), sum(weights[t] < needed for t in different), sum(weights[t] for t in different)


def split_url(url: str | None) -> tuple[str, str]:
    """(host with A-Z lowered, path); both empty without ``://``."""
    rest = url.partition("://") if url else ("", "", "")
    if not rest[1]:
        return "", ""
    whole = rest[2]
    stop = min((i for i in map(whole.find, "?#") if i >= 0), default=len(whole))
    host, slash, path = whole[:stop].partition("/")
    return "".join(c.lower() if "A" <= c <= "Z" else c for c in host), slash + path


def best_rule(host: str, path: str, rules) -> tuple[str, str] | None:
    """(rule text, verdict) of the longest rule that fits host (or a parent domain) and path."""
    fits = [(len(h) + len(p), h + p, verdict) for verdict, h, p in rules if (host == h or host.endswith("." + h)) and path.startswith(p)]
    return max(fits)[1:] if fits else None


def judge_urls(pages: DataFrame, rules=RULES, weights: dict[str, float] = WEIGHTS, needed: float = 2.0) -> DataFrame:
    """One row per page: page_id, url, host, path, rule, verdict, strict_hits, soft_terms, weight."""
    sent = pages.sparkSession.sparkContext.broadcast({k.lower(): v for k, v in weights.items()})

    def judge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        trie = vocabulary(sent.value)
        for batch in batches:
            rows = []
            for url in batch.column(1).to_pylist():
                host, path = split_url(url)
                found = best_rule(host, path, rules)
                hard, mild, weight = weigh(found_terms(trie, url), sent.value, needed)
                own = "block" if weight >= needed else "allow"
                rows.append((host, path, *(found or (None, own)), hard, mild, weight))
            columns = list(zip(*rows, strict=True)) or [()] * 7
            kinds = [pa.string()] * 4 + [pa.int32()] * 2 + [pa.float64()]
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), batch.column(1), *(pa.array(c, k) for c, k in zip(columns, kinds, strict=True))],
                names=["page_id", "url", "host", "path", "rule", "verdict", "strict_hits", "soft_terms", "weight"],
            )

    asked = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"))
    return asked.mapInArrow(judge, "page_id long, url string, host string, path string, rule string, verdict string, strict_hits int, soft_terms int, weight double")
