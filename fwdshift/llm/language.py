"""Language identification by rank-order profiles.

A profile is the ranked list of a language's `size` most frequent character n-grams (1 to 3, words
padded by blanks). A document's own ranked list is compared with each profile by the out-of-place
distance: the sum over the document's n-grams of the difference in rank, or `size` where the profile
lacks the n-gram. The least distance wins; ties go to the first language in alphabetical order.

Profiles are fitted on at most `fit_rows` labelled documents a language (documented bound, least hash
of doc_id first) and then shipped; their size doesn't depend on the corpus. Every document is scored
on its whole text.

Defined results: null, empty and letterless texts get the language NULL with distance NULL; repeated
rows get one result each; null language labels are no training data; without any labelled document
every language is NULL; equally frequent n-grams rank by code; an empty table gives an empty result; texts are read
whole; other columns, also of clashing names, are not looked at.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import arrow_rows, pick, pick_docs

SIZE = 300
_BITS = 21


def _letters() -> np.ndarray:
    """Code point to its lower-case letter, or a blank for whatever is no letter (the basic plane)."""
    low = np.full(0x10000, 32, np.uint64)
    for c in range(0x10000):
        ch = chr(c)
        if ch.isalpha():
            lower = ch.lower()
            low[c] = ord(lower) if len(lower) == 1 else c
    return low


_LOW: list[np.ndarray] = []


def _codes(text: str) -> np.ndarray:
    if not _LOW:
        _LOW.append(_letters())
    raw = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)
    low = np.where(raw < 0x10000, _LOW[0][np.minimum(raw, 0xFFFF)], raw.astype(np.uint64))
    low = np.concatenate([[np.uint64(32)], low, [np.uint64(32)]])
    keep = np.ones(len(low), bool)
    keep[1:] = (low[1:] != 32) | (low[:-1] != 32)  # runs of blanks become one
    return low[keep]


def grams(text: str) -> np.ndarray:
    """The n-grams of a text as integers, one for each occurrence; none spans two words."""
    c = _codes(text)
    b = np.uint64(_BITS)
    one = c[c != 32]
    two = (c[:-1] << b) | c[1:]
    inner = c[1:-1] != 32
    three = ((two[:-1] << b) | c[2:])[inner]
    return np.concatenate([one, two[(c[:-1] != 32) | (c[1:] != 32)], three])


def ranked(codes: np.ndarray, size: int = SIZE) -> np.ndarray:
    """The `size` most frequent n-grams, most frequent first, ties by code."""
    if not len(codes):
        return codes
    codes = np.sort(codes)
    at = np.flatnonzero(np.append(True, codes[1:] != codes[:-1]))
    count = np.diff(np.append(at, len(codes)))
    values = codes[at]
    if len(count) > size:
        least = np.partition(count, len(count) - size)[len(count) - size]
        values, count = values[count >= least], count[count >= least]
    return values[np.argsort(-count, kind="stable")][:size]


def profiles(pairs: list[tuple[str, str]], size: int = SIZE) -> dict[str, tuple[np.ndarray, np.ndarray]]:
    """By language, from (language, text): the profile's codes in order of code, and their ranks."""
    out = {}
    for lang in sorted({x for x, _ in pairs}):
        top = ranked(np.concatenate([grams(t) for x, t in pairs if x == lang]), size)
        order = np.argsort(top, kind="stable")
        out[lang] = (top[order], order)
    return out


def identify(text: str | None, known: dict, size: int = SIZE) -> tuple[str | None, int | None]:
    """(language, out-of-place distance) of the nearest profile."""
    own = ranked(grams(text), size) if text else np.empty(0)
    if not len(own) or not known:
        return None, None
    place = np.arange(len(own))
    best = None
    for lang, (codes, ranks) in known.items():
        at = np.minimum(np.searchsorted(codes, own), len(codes) - 1)
        distance = int(np.where(codes[at] == own, np.abs(ranks[at] - place), size).sum())
        if best is None or distance < best[1]:
            best = (lang, distance)
    return best


def fit(docs: DataFrame, fit_rows: int = 200, size: int = SIZE) -> dict:
    """Profiles from at most `fit_rows` documents of each language."""
    d = pick(docs, "doc_id", "text", "lang").where("text is not null and lang is not null").select("doc_id", "lang")
    w = Window.partitionBy("lang").orderBy(F.xxhash64("doc_id"), "doc_id")
    chosen = d.distinct().withColumn("n", F.row_number().over(w)).where(F.col("n") <= fit_rows).select("doc_id", "lang")
    # bounded: fit_rows documents a language
    texts = pick(docs, "doc_id", "text", "lang").where("text is not null").join(F.broadcast(chosen), ["doc_id", "lang"]).dropDuplicates(["doc_id", "lang"])
    got = sorted((r["lang"], r["doc_id"], r["text"]) for r in texts.collect())
    return profiles([(lang, text) for lang, _, text in got], size)


FOUND = pa.schema([("doc_id", pa.int64()), ("language", pa.string()), ("distance", pa.int64())])


def languages(docs: DataFrame, fit_rows: int = 200, size: int = SIZE) -> DataFrame:
    """(doc_id, language, distance) for every document."""
    known = docs.sparkSession.sparkContext.broadcast(fit(docs, fit_rows, size))

    def batch(cols):
        got = [identify(t, known.value, size) for t in cols["text"]]
        return {"doc_id": cols["doc_id"], "language": [g[0] for g in got], "distance": [g[1] for g in got]}

    return pick_docs(docs).mapInArrow(arrow_rows(batch, FOUND), "doc_id bigint, language string, distance bigint")
