"""Benchmark decontamination with one Aho-Corasick automaton.

Every benchmark item is normalised (NFKC, lower case, runs of word characters joined by one blank)
and entered into one automaton, with a blank at both ends so that matches begin and end at words.
Each text is normalised and scanned once, whole; hits are mapped back to character offsets of the
original text. The mapping is only built for the few texts that have a hit.

The benchmark is the small side: its normalised items are shipped to the executors, where each worker builds
the automaton once. It is one as long as the items hold `max_pattern_mb` characters; a larger benchmark is
cut into sets of that size and texts are scanned once for each set, so no memory grows with the benchmark
and the answer doesn't change.

Defined results: null or empty text has no hit; a null or empty benchmark text is no pattern, every other one
is, however short; items with equal normalised text all report; overlapping hits all report; repeated rows report
once each; an empty table gives an empty result; texts are read whole; other columns, also of clashing names, pass
through where documents are dropped and aren't looked at else.
"""

from __future__ import annotations

import re
import unicodedata
import uuid
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import arrow_rows, pick, pick_docs, transform_rows

WORD = re.compile("[\\w\u0300-\u036f]+")
HITS = pa.schema([("doc_id", pa.int64()), ("item_id", pa.int64()), ("start_char", pa.int64()), ("end_char", pa.int64())])
HITS_DDL = "doc_id bigint, item_id bigint, start_char bigint, end_char bigint"


def _plain(word: str) -> str:
    return unicodedata.normalize("NFKC", word).lower()


def normalise(text: str) -> str:
    """Words in NFKC and lower case, joined by single blanks."""
    if unicodedata.is_normalized("NFKC", text):
        return " ".join(WORD.findall(text)).lower()
    return " ".join(_plain(w) for w in WORD.findall(text))


def word_spans(text: str) -> list[tuple[int, int, int]]:
    """For each word: its start in the normalised text, and start and end in the original."""
    plain = unicodedata.is_normalized("NFKC", text)
    at, out = 0, []
    for m in WORD.finditer(text):
        out.append((at, m.start(), m.end()))
        at += len(m.group().lower() if plain else _plain(m.group())) + 1
    return out


Patterns = tuple[tuple[str, tuple[int, ...]], ...]
_BUILT: dict[str, object] = {}


def automaton(patterns: Patterns, token: str | None = None):
    """The automaton of (normalised text, its items); kept by this worker under `token` until another one comes."""
    if token is not None and token in _BUILT:
        return _BUILT[token]
    import ahocorasick

    auto = ahocorasick.Automaton()
    for text, items in patterns:
        auto.add_word(f" {text} ", (len(text), items))
    auto.make_automaton()
    if token is not None:
        _BUILT.clear()
        _BUILT[token] = auto
    return auto


def find(text: str | None, auto) -> list[tuple[int, int, int]]:
    """(item, start, end) of every pattern occurrence, offsets in the original text."""
    if not text or not len(auto):
        return []
    norm = normalise(text)
    hits = [(end - size, size, items) for end, (size, items) in auto.iter(f" {norm} ")]
    if not hits:
        return []
    spans = word_spans(text)
    first = {s: i for i, (s, _, _) in enumerate(spans)}
    last = {s + w: i for i, (s, w) in enumerate(zip((x[0] for x in spans), _lengths(spans, len(norm))))}
    out = []
    for start, size, items in hits:
        # offsets in " norm ": the pattern's text begins one after its leading blank, which shifts back by one
        a, b = first[start - 1], last[start - 1 + size]
        out += [(i, spans[a][1], spans[b][2]) for i in items]
    return sorted(out)


def _lengths(spans: list[tuple[int, int, int]], total: int) -> list[int]:
    starts = [s for s, _, _ in spans] + [total + 1]
    return [b - a - 1 for a, b in zip(starts, starts[1:])]


def pattern_sets(benchmark: DataFrame, max_pattern_mb: float = 64.0) -> Iterator[Patterns]:
    """Normalised items, one set for each automaton; the driver holds one set at a time."""
    norm = pa.schema([("norm", pa.string()), ("item_id", pa.int64())])
    rows = pick(benchmark, "text", "item_id").where("text is not null and item_id is not null").select(F.col("text").cast("string").alias("text"), F.col("item_id").cast("bigint").alias("item_id"))
    flat = rows.mapInArrow(arrow_rows(lambda c: {"norm": [normalise(t) for t in c["text"]], "item_id": c["item_id"]}, norm), "norm string, item_id bigint")
    held, size = [], 0
    for r in flat.where("norm <> ''").groupBy("norm").agg(F.array_sort(F.collect_set("item_id")).alias("items")).orderBy("norm").toLocalIterator():
        if held and size + len(r["norm"]) > max_pattern_mb * 1e6:
            yield tuple(held)
            held, size = [], 0
        held.append((r["norm"], tuple(r["items"])))
        size += len(r["norm"])
    yield tuple(held)


def contamination(docs: DataFrame, benchmark: DataFrame, max_pattern_mb: float = 64.0) -> DataFrame:
    """(doc_id, item_id, start_char, end_char): each occurrence of a benchmark item in a document."""
    out = None
    for patterns in pattern_sets(benchmark, max_pattern_mb):
        shipped, token = docs.sparkSession.sparkContext.broadcast(patterns), uuid.uuid4().hex

        def batch(cols, shipped=shipped, token=token):
            auto = automaton(shipped.value, token)
            rows = [(doc, *hit) for doc, text in zip(cols["doc_id"], cols["text"]) for hit in find(text, auto)]
            return {n: [r[i] for r in rows] for i, n in enumerate(HITS.names)}

        found = pick_docs(docs).mapInArrow(arrow_rows(batch, HITS), HITS_DDL)
        out = found if out is None else out.unionByName(found)
    return out


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, max_pattern_mb: float = 64.0) -> DataFrame:
    """`docs` without the documents that contain a benchmark item; all columns stay."""
    for patterns in pattern_sets(benchmark, max_pattern_mb):
        shipped, token = docs.sparkSession.sparkContext.broadcast(patterns), uuid.uuid4().hex

        @F.pandas_udf("boolean")
        def clean(text, shipped=shipped, token=token):
            import pandas as pd

            auto = automaton(shipped.value, token)
            return pd.Series([not isinstance(t, str) or not len(auto) or next(auto.iter(f" {normalise(t)} "), None) is None for t in text], dtype=bool)

        docs = transform_rows(docs, lambda c, clean=clean: ({}, clean(c["text"].cast("string"))))
    return docs
