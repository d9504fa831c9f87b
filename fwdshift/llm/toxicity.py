"""Toxicity by a chain of linear classifiers.

The categories are predicted one after the other; each later model gets the probabilities of the
earlier categories as features. In training these are out-of-fold predictions, so that a later
model never sees a probability that was fitted on its own row. The last link is the labelled
category `toxic`. The earlier ones are label columns where the table has them (`categories`); where it has none
they are kinds of toxic documents found in the sample: its toxic documents fall into `KINDS` clusters by the vocabulary
that marks toxic documents (spherical k-means), in whatever languages the sample holds.

Features are words (lower case) and word beginnings of 4 to 6 letters, which cover inflections; a
feature's value is the number of distinct words of the text that have it. All features of significant log
odds for some labelled category are taken, for each fold from its own training part; each model is an
L2 logistic regression. The chain is fitted on at most `fit_rows` labelled documents (documented bound, least hash
of doc_id first), which bounds the shipped model; scoring reads every text whole.

Defined results: null text counts as empty; an empty text scores by the intercepts alone; repeated
rows get one result each; equal scores fall on one side of the threshold; without labels of both classes every
probability is 0 and nothing is toxic; an empty table gives an empty result; other columns, also of clashing names,
are not looked at.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import arrow_rows, pick_docs, sample_labelled

WORD = re.compile(r"\w+")
KINDS = 3


@dataclass(frozen=True)
class Chain:
    names: tuple[str, ...]  # the last is toxic
    words: dict[str, int]
    weights: np.ndarray  # (categories, words)
    intercepts: np.ndarray
    links: np.ndarray  # (categories, categories): weight of an earlier category's probability
    cut: float  # the threshold for `toxic` of the best F1 among out-of-fold predictions

    def score(self, texts: list[str | None]) -> np.ndarray:
        """Probabilities (texts, categories)."""
        n = len(self.names)
        out = np.zeros((len(texts), n))
        linear = np.tile(self.intercepts, (len(texts), 1))
        known = _Known(self.words)
        for i, t in enumerate(texts):
            found = [f for w in set(WORD.findall((t or "").lower())) for f in known[w]]
            if found:
                ids, count = np.unique(found, return_counts=True)
                linear[i] += self.weights[:, ids] @ count
        for c in range(n):
            out[:, c] = _sigmoid(linear[:, c] + out[:, :c] @ self.links[c, :c])
        return out


def features(word: str) -> tuple[str, ...]:
    """The word and its beginnings."""
    return (word, *("^" + word[:k] for k in (4, 5, 6) if len(word) >= k))


class _Known(dict):
    """Word to the model's features that it has; forgets when it grows large."""

    def __init__(self, index):
        super().__init__()
        self.index = index

    def __missing__(self, word):
        if len(self) > 300_000:
            self.clear()
        got = tuple(self.index[f] for f in features(word) if f in self.index)
        self[word] = got
        return got


def _sigmoid(z):
    return 1 / (1 + np.exp(-np.clip(z, -40, 40)))


def _logistic(rows, cols, vals, n, m, extra, y, l2=0.05, rounds=120):
    """L2 logistic regression on a sparse matrix of values plus dense `extra` columns; diagonally scaled steps."""
    k = extra.shape[1]
    w, v, b = np.zeros(m), np.zeros(k), 0.0
    gw, gv, gb = np.full(m, 1e-8), np.full(k, 1e-8), 1e-8
    for _ in range(rounds):
        z = b + np.bincount(rows, w[cols] * vals, n) + extra @ v
        r = _sigmoid(z) - y
        dw, dv, db = np.bincount(cols, r[rows] * vals, m) + l2 * w, extra.T @ r + l2 * v, r.sum()
        gw, gv, gb = gw + dw * dw, gv + dv * dv, gb + db * db
        w, v, b = w - 0.5 * dw / np.sqrt(gw), v - 0.5 * dv / np.sqrt(gv), b - 0.5 * db / np.sqrt(gb)
    return w, v, b


def log_odds(pos, total, p1, p0):
    """How many standard errors the log odds of each feature lie over 0, from the documents that have it."""
    a, b, c, d = pos + 0.5, total - pos + 0.5, p1 - pos + 0.5, p0 - (total - pos) + 0.5
    return np.log(a * d / (b * c)) / np.sqrt(1 / a + 1 / b + 1 / c + 1 / d)


class Table:
    """(document, feature, value) of the sample."""

    def __init__(self, texts: list[str | None]):
        ids: dict[str, int] = {}
        doc, word = [], []
        for i, t in enumerate(texts):
            bag = [ids.setdefault(w, len(ids)) for w in set(WORD.findall((t or "").lower()))]
            doc.append(np.full(len(bag), i))
            word.append(np.array(bag, np.int64))
        doc, word = (np.concatenate(x) if x else np.empty(0, np.int64) for x in (doc, word))
        names: dict[str, int] = {}
        has = [[names.setdefault(f, len(names)) for f in features(w)] for w in ids]
        size = np.array([len(h) for h in has], np.int64)
        flat, begin = np.array([f for h in has for f in h], np.int64), np.cumsum(size) - size
        n = size[word]
        at = np.repeat(begin[word] - np.append(0, np.cumsum(n)[:-1])[: len(n)], n) + np.arange(n.sum())
        key, count = np.unique(np.repeat(doc, n) * max(1, len(names)) + flat[at], return_counts=True)
        self.names, self.n = list(names), len(texts)
        self.doc, self.feature = key // max(1, len(names)), key % max(1, len(names))
        self.value = count.astype(float)

    def select(self, inside: np.ndarray, ys: list[np.ndarray], least: int = 3, z: float = 4.0) -> np.ndarray:
        """Features of significant log odds for some category among the documents `inside`, in order of their strength."""
        m = len(self.names)
        mine = inside[self.doc]
        total = np.bincount(self.feature[mine], minlength=m).astype(float)
        strength = np.full(m, -np.inf)
        for y in ys:
            p1 = y[inside].sum()
            p0 = inside.sum() - p1
            if p1 and p0:
                pos = np.bincount(self.feature[mine], y[self.doc[mine]], minlength=m)
                strength = np.maximum(strength, log_odds(pos, total, p1, p0))
        strength[total < least] = -np.inf
        order = np.argsort(-strength, kind="stable")
        return order[strength[order] > z]

    def columns(self, chosen: np.ndarray):
        """rows, columns, values of the chosen features."""
        at = np.full(len(self.names), -1)
        at[chosen] = np.arange(len(chosen))
        keep = at[self.feature] >= 0
        return self.doc[keep], at[self.feature[keep]], self.value[keep]


def kinds_of(table: Table, toxic: np.ndarray, kinds: int = KINDS, rounds: int = 20) -> list[np.ndarray]:
    """Toxic documents in clusters of similar vocabulary, the largest first: a 0/1 column for each."""
    chosen = table.select(np.ones(table.n, bool), [toxic])
    rows, cols, _ = table.columns(chosen)
    which = np.flatnonzero(toxic > 0)
    if not len(which) or not len(chosen):
        return [np.zeros(table.n) for _ in range(kinds)]
    x = np.zeros((len(which), len(chosen)), np.float32)
    at = np.full(table.n, -1)
    at[which] = np.arange(len(which))
    mine = at[rows] >= 0
    x[at[rows[mine]], cols[mine]] = 1
    x *= np.log(len(which) / np.maximum(1, x.sum(0))) + 0.1  # what all toxic documents share tells no kinds apart
    x /= np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-9)
    centres = x[[int(np.argmax(x.sum(1)))]]
    while len(centres) < min(kinds, len(which)):  # the document farthest from all centres
        centres = np.vstack([centres, x[int(np.argmin((x @ centres.T).max(1)))]])
    for _ in range(rounds):
        label = np.argmax(x @ centres.T, 1)
        centres = np.stack([x[label == c].sum(0) if (label == c).any() else centres[c] for c in range(len(centres))])
        centres /= np.maximum(np.linalg.norm(centres, axis=1, keepdims=True), 1e-9)
    order = np.argsort(-np.bincount(label, minlength=kinds), kind="stable")
    out = []
    for c in order:
        y = np.zeros(table.n)
        y[which[label == c]] = 1
        out.append(y)
    return out


def fit_rows_to_chain(texts, toxic, categories: dict[str, list] | None = None, folds: int = 3) -> Chain | None:
    """The chain from labelled texts (and their labelled categories); None without both classes."""
    toxic = np.asarray(toxic, float)
    if len(set(toxic.tolist())) < 2:
        return None
    table = Table(texts)
    earlier = {k: np.asarray(v, float) for k, v in categories.items()} if categories else {f"kind_{i + 1}": y for i, y in enumerate(kinds_of(table, toxic))}
    names, ys = (*earlier, "toxic"), [*earlier.values(), toxic]
    marked = ys if categories else [toxic]
    n, k = len(texts), len(names)
    fold, held = np.arange(n) % folds, np.zeros((n, k))
    for f in range(folds):
        inside = fold != f
        rows, cols, vals = table.columns(chosen := table.select(inside, marked))
        mine, ids = inside[rows], np.cumsum(inside) - 1
        # inside a fold's training part the links learn from held-out predictions of the folds within it
        inner = np.zeros((n, k))
        half = np.cumsum(inside) % 2 == 0
        for c, y in enumerate(ys):
            for side in (half, ~half):
                fit_on, other = inside & side, inside & ~side
                use, pos = fit_on[rows], np.cumsum(fit_on) - 1
                w, v, b = _logistic(pos[rows[use]], cols[use], vals[use], int(fit_on.sum()), len(chosen), inner[fit_on, :c], y[fit_on])
                inner[other, c] = _sigmoid(b + np.bincount(rows, w[cols] * vals, n) + inner[:, :c] @ v)[other]
            w, v, b = _logistic(ids[rows[mine]], cols[mine], vals[mine], int(inside.sum()), len(chosen), inner[inside, :c], y[inside])
            held[~inside, c] = _sigmoid(b + np.bincount(rows, w[cols] * vals, n) + held[:, :c] @ v)[~inside]
    chosen = table.select(np.ones(n, bool), marked)
    rows, cols, vals = table.columns(chosen)
    weights, intercepts, links = np.zeros((k, len(chosen))), np.zeros(k), np.zeros((k, k))
    for c, y in enumerate(ys):
        weights[c], links[c, :c], intercepts[c] = _logistic(rows, cols, vals, n, len(chosen), held[:, :c], y)
    return Chain(names, {table.names[f]: i for i, f in enumerate(chosen.tolist())}, weights, intercepts, links, _best_cut(held[:, -1], toxic))


def _best_cut(p, y):
    order = np.argsort(-p, kind="stable")
    hits = np.cumsum(y[order])
    f1 = 2 * hits / (np.arange(1, len(y) + 1) + y.sum())
    last = np.append(np.diff(p[order]) != 0, True)  # ties go together
    k = int(np.argmax(np.where(last, f1, 0)))
    below = p[order][k + 1] if k + 1 < len(y) else 0.0
    return float((p[order][k] + below) / 2)


def fit(docs: DataFrame, labels: DataFrame, fit_rows: int = 4000, categories: tuple[str, ...] = ()) -> Chain | None:
    got = sample_labelled(docs, labels, "toxic", fit_rows, categories).collect()  # bounded by fit_rows
    got.sort(key=lambda r: r["doc_id"])
    given = {c: [float((r[f"y_{c}"] or 0) > 0) for r in got] for c in categories}
    return fit_rows_to_chain([r["text"] for r in got], [float(r["y"] > 0) for r in got], given)


def scores(docs: DataFrame, labels: DataFrame, threshold: float | None = None, fit_rows: int = 4000, categories: tuple[str, ...] = ()) -> DataFrame:
    """(doc_id, p_<category>..., is_toxic) for every document; the threshold is the chain's own unless given."""
    names = [f"p_{c}" for c in (*(categories or [f"kind_{i + 1}" for i in range(KINDS)]), "toxic")]
    schema = pa.schema([("doc_id", pa.int64()), *[(n, pa.float64()) for n in names], ("is_toxic", pa.bool_())])
    chain = docs.sparkSession.sparkContext.broadcast(fit(docs, labels, fit_rows, categories))

    def batch(cols):
        c = chain.value
        if c is None:
            return {"doc_id": cols["doc_id"], **{n: np.zeros(len(cols["text"])) for n in names}, "is_toxic": np.zeros(len(cols["text"]), bool)}
        p = c.score(cols["text"])
        by = dict(zip((f"p_{x}" for x in c.names), p.T))
        return {"doc_id": cols["doc_id"], **{n: by.get(n, np.zeros(len(p))) for n in names}, "is_toxic": p[:, -1] >= (c.cut if threshold is None else threshold)}

    return pick_docs(docs).mapInArrow(arrow_rows(batch, schema), "doc_id bigint, " + ", ".join(f"{n} double" for n in names) + ", is_toxic boolean")


def toxic_documents(docs: DataFrame, labels: DataFrame, threshold: float | None = None, fit_rows: int = 4000, categories: tuple[str, ...] = ()) -> DataFrame:
    """The documents found toxic, with their category probabilities."""
    return scores(docs, labels, threshold, fit_rows, categories).where("is_toxic")
