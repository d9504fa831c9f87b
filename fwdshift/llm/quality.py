"""Quality rules: gradient-boosted trees over document statistics.

The statistics of a document are computed over its whole text. The trees are fitted on at most
`fit_rows` labelled documents (documented bound; least hash of doc_id first), with monotonic
constraints on chosen statistics (`MONOTONE`), and flattened into node arrays that score whole
batches. Scoring covers every document.

Defined results: null text counts as the empty text; the empty text and texts without a word get
all-zero statistics and are scored like any other; repeated rows get one result each; without usable
labels of both classes every document is kept with probability 1; a probability equal to the threshold is kept; an
empty table gives an empty result; texts are read whole; other columns, also of clashing names, pass through where
documents are dropped and aren't looked at else.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import arrow_rows, pick_docs, sample_labelled, transform_rows
from .trees import Trees, boost

FEATURES = (
    "log_words", "mean_word_len", "alpha_share", "upper_share", "symbol_share", "digit_share",
    "unique_share", "top_word_share", "repeat_share", "dup_line_share", "log_lines", "end_punct_share",
)
#: more symbols, digits, capitals, repeats and copied lines never raise the quality
MONOTONE = dict(symbol_share=-1, digit_share=-1, upper_share=-1, top_word_share=-1, repeat_share=-1, dup_line_share=-1)

_KIND = np.zeros(256, np.int64)  # 0 other, 1 lower or non-ASCII, 2 upper, 3 digit, 4 white, 5 symbol, 6 plain punctuation
for _c in range(256):
    _ch = chr(_c)
    _KIND[_c] = 1 if _c >= 128 or _ch.islower() else 2 if _ch.isupper() else 3 if _ch.isdigit() else 4 if _ch.isspace() else 6 if _ch in ".,;:'\"?-()" else 5 if 32 < _c < 127 else 0


def statistics(text: str | None) -> list[float]:
    """The values of FEATURES for one whole text."""
    text = text or ""
    words = text.split()
    if not words:
        return [0.0] * len(FEATURES)
    raw = np.frombuffer(text.encode("utf-8", "replace"), np.uint8)
    kinds = np.bincount(_KIND, np.bincount(raw, minlength=256), 7)
    dense = max(len(raw) - kinds[4], 1)
    upper = sum(map(str.isupper, words)) / len(words)
    counts: dict[str, int] = {}
    for w in words:
        counts[w] = counts.get(w, 0) + 1
    lines = [x for x in text.split("\n") if x.strip()]
    pairs = set(zip(words, words[1:]))
    return [
        float(np.log1p(len(words))),
        float(dense / len(words)),
        float((kinds[1] + kinds[2]) / dense),
        upper,
        float(kinds[5] / dense),
        float(kinds[3] / dense),
        len(counts) / len(words),
        max(counts.values()) / len(words),
        1 - len(pairs) / max(len(words) - 1, 1) if len(words) > 1 else 0.0,
        1 - len(set(lines)) / max(len(lines), 1),
        float(np.log1p(len(lines))),
        sum(x.rstrip()[-1:] in ".?!" for x in lines) / max(len(lines), 1),
    ]


STATS = pa.schema([("doc_id", pa.int64()), ("y", pa.int32()), ("x", pa.list_(pa.float64()))])


def fit(docs: DataFrame, labels: DataFrame, fit_rows: int = 6000, trees: int = 60, depth: int = 4) -> Trees | None:
    """Trees for P(quality = 1) from at most `fit_rows` labelled documents; None without both classes."""
    got = sample_labelled(docs, labels, "quality", fit_rows).select("doc_id", "y", "text").mapInArrow(
        arrow_rows(lambda c: {"doc_id": c["doc_id"], "y": c["y"], "x": [statistics(t) for t in c["text"]]}, STATS), "doc_id bigint, y int, x array<double>"
    )
    rows = sorted(got.collect(), key=lambda r: r["doc_id"])  # bounded by fit_rows
    y = np.array([r["y"] > 0 for r in rows], float)
    if len(set(y.tolist())) < 2:
        return None
    return boost(np.array([r["x"] for r in rows]), y, trees, depth, monotone=[MONOTONE.get(f, 0) for f in FEATURES])


def probabilities(model: Trees | None, texts: list[str | None]) -> np.ndarray:
    if model is None or not texts:
        return np.ones(len(texts))
    return 1 / (1 + np.exp(-model.raw(np.array([statistics(t) for t in texts]))))


SCORES = pa.schema([("doc_id", pa.int64()), ("p_quality", pa.float64()), ("keep", pa.bool_())])


def scores(docs: DataFrame, labels: DataFrame, threshold: float = 0.5, fit_rows: int = 6000) -> DataFrame:
    """(doc_id, p_quality, keep) for every document."""
    model = docs.sparkSession.sparkContext.broadcast(fit(docs, labels, fit_rows))

    def batch(cols):
        p = probabilities(model.value, cols["text"])
        return {"doc_id": cols["doc_id"], "p_quality": p, "keep": p >= threshold}

    return pick_docs(docs).mapInArrow(arrow_rows(batch, SCORES), "doc_id bigint, p_quality double, keep boolean")


def keep_good(docs: DataFrame, labels: DataFrame, threshold: float = 0.5, fit_rows: int = 6000) -> DataFrame:
    """`docs` without the rejected documents; all columns stay."""
    model = docs.sparkSession.sparkContext.broadcast(fit(docs, labels, fit_rows))

    @F.pandas_udf("boolean")
    def good(text):
        import pandas as pd

        return pd.Series(probabilities(model.value, [t if isinstance(t, str) else None for t in text]) >= threshold)

    return transform_rows(docs, lambda c: ({}, good(c["text"].cast("string"))))
