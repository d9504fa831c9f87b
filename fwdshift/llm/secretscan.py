"""Secret scans: candidates, then a random forest that removes false positives.

Candidates are found by expressions over the whole text: private key blocks, passwords in URLs
(`//user:password@`), the values of assignments from `MIN_VALUE` characters (`name=value`, `name: value`,
`"name": "value"`, several in a run; from `MIN_NAMED` ones where the name holds a key word), and the other tokens of
at least `MIN_LEN` characters; all but key blocks and passwords in URLs hold digits, odd capitals or several kinds of
characters. A random forest judges each one on its length, character transitions (mean log probability under a
bigram model of ordinary words, and changes of character class), entropy, coverage by dictionary words, path-like
context, and the neighbouring words. The dictionary is what the corpus itself uses: all words in at least `SHARE` of
its documents (and in two), counted over all of them, besides a short list of words common in code.

The forest is trained from labelled findings (before, candidate, after, is_secret): a table or a list. Without one it
takes the generated ones of `labelled_findings` (seeded; keys, tokens, passwords, URLs and key blocks against card
numbers, addresses, hashes in paths, identifiers, placeholders and compound words).

The model is bounded: `fit_rows` findings of least hash, and at most (mean words of a document) / `SHARE` dictionary
words. Every text is scanned whole, and offsets are those of the text. A candidate is judged on all of its characters, however
long, with `BEFORE` characters of context before it and `AFTER` after it.

Defined results: null and empty texts have no finding; equal candidates in one text report at each
place; of overlapping candidates the first kind named above stays; equal scores fall on one side of the threshold;
repeated rows report once each; an empty table gives an empty result; redaction replaces a finding by [SECRET] and sets
n_chars to the new length (null where the text is null); other columns, also of clashing names, pass through there.
"""

from __future__ import annotations

import math
import random
import re
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import arrow_rows, pick, pick_docs, transform_rows
from .hashing import LETTERS, beginnings, words
from .trees import Trees, forest

MIN_LEN, MIN_VALUE, MIN_NAMED = 12, 8, 6
SHARE = 1e-4
BEFORE, AFTER = 60, 20  # characters of context that the forest is shown
EDGE = ".,;:!?\"'`()[]{}<>|*#$%&"
KEYWORDS = ("token", "password", "passwd", "pwd", "secret", "apikey", "api_key", "key", "auth", "bearer", "credential", "access", "private")
# a name and its link, with blanks and quotes around the link; the value is read from there on
LINK = re.compile(r"(?<![\w.\-])([A-Za-z_][\w.\-]*)(?:\\?[\"'])?[ \t]{0,8}(?::=|=>|[:=])(?![:=/])[ \t]{0,8}")
QUOTED = re.compile(r"\\?([\"'`])([^\s\"'`\\]+)\\?\1")
PLAIN = re.compile(r"[^\s\"'`,;<>(){}\[\]&\\]+")
BARE = re.compile(r"[^\s\"'`]{%d,}" % MIN_LEN)  # up to a blank, or in a run of its own
USERINFO = re.compile(r"://[^\s/:@\"'<>]{1,256}:([^\s/@\"'<>]{4,})@")
KEY_BLOCK = re.compile(r"-----BEGIN [A-Z ]{0,40}PRIVATE KEY(?: BLOCK)?-----.*?(?:-----END [A-Z ]{0,40}PRIVATE KEY(?: BLOCK)?-----|\Z)", re.S)
NESTED = re.compile(r"[^\s\"'`,;<>(){}\[\]&?=|]+")
DICTIONARY = frozenset(
    "the and that this with from have for are was were not you your will can all has its his her they their one two out new get set use user name file path test data index value item list type key code base main home page site line time date size count number mail example local host server client config default version build release update change create delete read write open close start stop load save find search sort order group table column row field string integer float double boolean true false null none some thing word text token password secret".split()
)
WORDLIKE = (
    "the of and to in is that for it as was with be by on not he his but at are this have from or had an they which one you were her all she there would their we him been has when who will more no if out so said what up its about into than them can only other new some could time these two may then do first any my now such like our over man me even most made after also did many before must through back years where much your way well down should because each just those people how too little state good very make world still own see men work long get here between both life being under never day same another know while last might us great old year off come since against go came right used take three"
).split()
CLASSES = np.zeros(128, int)
for _i in range(128):
    CLASSES[_i] = 0 if chr(_i).islower() else 1 if chr(_i).isupper() else 2 if chr(_i).isdigit() else 3


@dataclass(frozen=True)
class Model:
    trees: Trees
    transitions: np.ndarray
    dictionary: Dictionary


class Dictionary:
    """Words by hash: a sorted array, and the list of words common in code."""

    def __init__(self, hashes: np.ndarray):
        own, _ = words(sorted(DICTIONARY | set(WORDLIKE)), LETTERS)
        self.hashes = np.unique(np.concatenate([hashes, own]))

    def has(self, h: np.ndarray) -> np.ndarray:
        return self.hashes[np.minimum(np.searchsorted(self.hashes, h), len(self.hashes) - 1)] == h

    def __call__(self, some: list[str]) -> np.ndarray:
        return self.has(words(some, LETTERS)[0])

    def covered(self, low: str) -> int:
        """Characters of a lower-case candidate that are dictionary words or begin with one (the longest)."""
        total = 0
        for h, n, st in beginnings(re.findall(r"[a-z]{3,}", low), LETTERS):
            total += int(np.maximum.reduceat(np.where((n >= 3) & self.has(h), n, 0), st).sum())
        return total


def corpus_words(docs: DataFrame, share: float = SHARE) -> np.ndarray:
    """Hashes of the words in at least `share` of all documents, and in two."""
    schema = pa.schema([("h", pa.int64()), ("n", pa.int64())])

    def run(batches):
        for b in batches:
            h, at = words(b.column(0), LETTERS)
            doc = np.repeat(np.arange(len(at) - 1), np.diff(at))
            order = np.lexsort((doc, h))
            h, doc = h[order], doc[order]
            once = np.append(True, (h[1:] != h[:-1]) | (doc[1:] != doc[:-1])) if len(h) else np.empty(0, bool)
            keys, n = np.unique(h[once], return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(keys.view(np.int64)), pa.array(n)], schema=schema)

    counted = pick_docs(docs).where("text is not null").select("text").mapInArrow(run, "h bigint, n bigint").groupBy("h").agg(F.sum("n").alias("n"))
    n = pick_docs(docs).where("text is not null").count()
    rows = counted.where(F.col("n") >= max(2, math.ceil(share * n))).select("h").toLocalIterator()
    return np.array([r["h"] for r in rows], np.int64).view(np.uint64)


def transitions() -> np.ndarray:
    """Log probabilities of character bigrams in ordinary words, smoothed."""
    counts = np.full((27, 27), 0.5)
    for w in [*WORDLIKE, *DICTIONARY]:
        ids = [0, *(ord(c) - 96 for c in w if "a" <= c <= "z"), 0]
        for a, b in zip(ids, ids[1:]):
            counts[a, b] += 1
    return np.log(counts / counts.sum(1, keepdims=True))


def features(before: str, cand: str, after: str, trans: np.ndarray, dictionary: Dictionary) -> list[float]:
    """Statistics of one candidate and its surroundings."""
    n = len(cand)
    low = cand.lower()
    ids = [ord(c) - 96 if "a" <= c <= "z" else 0 for c in low]
    mean = sum(trans[a, b] for a, b in zip(ids, ids[1:])) / max(n - 1, 1)
    kinds = [CLASSES[ord(c)] if ord(c) < 128 else 0 for c in cand]
    changes = sum(a != b for a, b in zip(kinds, kinds[1:])) / max(n - 1, 1)
    freq = [low.count(c) / n for c in set(low)]
    near = before.lower()
    digits = sum(k == 2 for k in kinds)
    hexes = sum(c in "0123456789abcdef" for c in low)
    tail = near[-24:]
    return [
        float(n),
        mean,
        changes,
        -sum(p * math.log2(p) for p in freq),
        dictionary.covered(low) / n,
        digits / n,
        sum(k == 1 for k in kinds) / n,
        sum(k == 3 for k in kinds) / n,
        hexes / n,
        float(cand.isdigit()),
        float("/" in cand or "\\" in cand or near[-1:] in "/\\@" and near != ""),
        float(cand.count(".")),
        float("@" in cand),
        float(any(k in tail for k in KEYWORDS)),
        float(near.rstrip()[-1:] in "=:" and near.strip() != ""),
        float(cand[:4] in ("AKIA", "ASIA", "ghp_", "gho_", "xoxb", "xoxp", "AIza", "sk_l", "sk-p", "glpa", "eyJh")),
        float(after[:1] in "/\\@."),
        float(cand.startswith("-----BEGIN")),
        float(":" in near.rpartition("//")[2] and after[:1] == "@"),
        float(any(k in near[-60:] for k in ("example", "sample", "commit", "sha", "version", "id ", "http"))),
    ]


def _odd(core: str) -> bool:
    """Whether a token holds digits, or words of odd capitals."""
    return any(c.isdigit() for c in core) or not all(p.islower() or p.isupper() or p.istitle() for p in re.findall(r"[^\W\d_]+", core))


def candidates(text: str | None) -> list[tuple[int, int]]:
    """(start, end) of each candidate in the text, in order; none overlap."""
    if not text:
        return []
    fixed = [m.span() for m in KEY_BLOCK.finditer(text)] if "PRIVATE KEY" in text else []
    inside = lambda a, b: any(a < y and x < b for x, y in fixed)
    if "://" in text:
        fixed += [m.span(1) for m in USERINFO.finditer(text) if not inside(*m.span(1))]
    out: list[tuple[int, int]] = []
    at = 0
    while named := LINK.search(text, at):
        at = named.end()
        quoted = QUOTED.match(text, at)
        value = quoted or PLAIN.match(text, at)
        if not value:
            continue
        a, b = value.span(2) if quoted else value.span()
        low = named[1].lower()
        key = any(k in low for k in KEYWORDS)
        if not quoted:
            if not key and LINK.match(text, a):  # a name of its own
                continue
            b -= len(text[a:b]) - len(text[a:b].rstrip(EDGE if not key else ".,;:?"))
        core = text[a:b]
        if len(core) >= (MIN_NAMED if key else MIN_VALUE) and (_odd(core) or (key and any(not c.isalnum() for c in core))):
            if not inside(a, b):
                out.append((a, b))
            at = value.end()
    out = sorted(out + fixed)
    found, i = [], 0
    for m in BARE.finditer(text):
        # what the assignments leave of this run
        while i < len(out) and out[i][1] <= m.start():
            i += 1
        cuts, j, begin = [], i, m.start()
        while j < len(out) and out[j][0] < m.end():
            cuts.append((begin, out[j][0]))
            begin, j = max(begin, out[j][1]), j + 1
        cuts.append((begin, m.end()))
        whole = len(cuts) == 1 and not any(c in text[m.start() : m.end()] for c in "={},;&<>()[]|")
        for a, b in cuts:
            for n in [None] if whole else NESTED.finditer(text, a, b):
                a0, b0 = (a, b) if n is None else n.span()
                token = text[a0:b0]
                core = token.strip(EDGE)
                if len(core) >= MIN_LEN and _odd(core):
                    a0 += token.index(core)
                    found.append((a0, a0 + len(core)))
    return sorted({*out, *found})


def labelled_findings(n: int = 3000, seed: int = 11) -> list[tuple[str, str, str, int]]:
    """Generated labelled findings: (before, candidate, after, is_secret)."""
    r = random.Random(seed)
    hexs, b64 = "0123456789abcdef", "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_-"
    upper, alnum = "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567", "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789"
    pick = lambda s, k: "".join(r.choice(s) for _ in range(k))
    word = lambda: "".join(r.choice(["th", "er", "on", "an", "re", "he", "in", "ed", "nd", "ha", "at", "en", "es", "of", "or", "nt", "ea", "ti", "to", "it", "st", "ch", "ung", "eau", "ción"]) for _ in range(r.randint(1, 4)))
    ctx = lambda: " ".join(word() for _ in range(4))
    out = []
    for _ in range(n):
        key = r.choice(["token", "password", "passwd", "secret", "api_key", "apikey", "auth_token", "access_key", "client_secret", "private_key"])
        link = r.choice(["=", ' = "', ": ", '="', " = ", ":"])
        kind = r.choice([0, 0, 1, 2, 3, 4, 5, 6, 7])
        if kind == 0:
            out.append((f"{ctx()} {key}{link}", pick(hexs, r.choice([16, 18, 20, 24, 32, 40, 40, 64])), f'" {ctx()}', 1))
        elif kind == 1:
            out.append((f"{ctx()} {key}{link}", pick(b64, r.randint(12, 64)), f" {ctx()}", 1))
        elif kind == 2:
            out.append((f"{ctx()} ", r.choice(["AKIA", "ASIA"]) + pick(upper + "0189", 16), f" {ctx()}", 1))
        elif kind == 3:
            out.append((f"{ctx()} ", r.choice(["ghp_", "gho_", "xoxb-", "sk_live_", "AIza", "glpat-"]) + pick(alnum, r.randint(20, 40)), f" {ctx()}", 1))
        elif kind == 4:
            out.append((f"{ctx()} {key}{link}", pick(alnum + "!@#$%", r.randint(10, 24)), f" {ctx()}", 1))
        elif kind == 6:
            out.append((f"{ctx()} {r.choice(['postgres', 'https', 'amqp', 'mysql', 'redis'])}://{r.choice(['admin', 'root', word()])}:", pick(alnum + "!$%-_", r.randint(6, 24)), f"@{word()}.example.org/{word()} {ctx()}", 1))
        elif kind == 7:
            name = r.choice(["RSA PRIVATE KEY", "PRIVATE KEY", "EC PRIVATE KEY", "OPENSSH PRIVATE KEY"])
            body = "\n".join(pick(b64[:-3], 64) for _ in range(r.randint(3, 26)))
            out.append((f"{ctx()}\n", f"-----BEGIN {name}-----\n{body}\n-----END {name}-----", f"\n{ctx()}", 1))
        else:
            out.append((f"Authorization: Bearer ", "eyJh" + pick(b64, r.randint(40, 100)), f" {ctx()}", 1))
        kind = r.randrange(10)
        if kind == 0:
            c = pick("0123456789", r.randint(12, 19))
        elif kind == 1:
            c = f"{word()}.{r.randint(1, 99)}@mail{r.randint(1, 9)}.example.com"
        elif kind == 2:
            c = ".".join(str(r.randint(0, 255)) for _ in range(4))
        elif kind == 3:
            c = "/".join(r.choice(["src", "home", "lib", word(), pick(hexs, 8)]) for _ in range(r.randint(3, 6)))
        elif kind == 4:
            c = f"{word().title()}{word().title()}{word().title()}{r.randint(1, 99)}"
        elif kind == 5:
            c = f"{r.randint(1990, 2030)}-{r.randint(1, 12):02d}-{r.randint(1, 28):02d}T{r.randint(0, 23):02d}:00:00"
        elif kind == 6:
            c = "-".join(pick(hexs, k) for k in (8, 4, 4, 4, 12))
        elif kind == 7:
            c = r.choice(["your_token_here1", "changeme_please1", "example-password1", "xxxxxxxxxxxx1234", "password123456", "${SECRET_VALUE_1}"])
        elif kind == 8:
            c = f"{word()}.{word().title()}{word()}" + word() * 2 + word().title()
        else:
            c = pick(hexs, r.choice([32, 40]))
        before = {3: f"{ctx()} /", 6: f"{ctx()} id ", 7: f"{ctx()} {key}{link}", 9: r.choice([f"{ctx()} commit ", f"{ctx()} sha ", "http://example.com/commit/"])}.get(kind, f"{ctx()} ")
        out.append((before, c, f" {ctx()}", 0))
    return out


def train(findings: list[tuple[str, str, str, int]], trees: int = 40, depth: int = 9, known: np.ndarray | None = None) -> Model:
    trans, dictionary = transitions(), Dictionary(np.empty(0, np.uint64) if known is None else known)
    x = [features(b[-BEFORE:], c, a[:AFTER], trans, dictionary) for b, c, a, _ in findings]
    return Model(forest(x, [float(f[3]) for f in findings], trees, depth), trans, dictionary)


def model_for(docs: DataFrame, findings: DataFrame | list[tuple[str, str, str, int]] | None = None, fit_rows: int = 20_000) -> Model:
    """The forest for a corpus. A table of findings has the columns before, candidate, after, is_secret; rows without a candidate or label are left out."""
    if isinstance(findings, DataFrame):
        some = pick(findings, "before", "candidate", "after", "is_secret").where("candidate <> '' and is_secret is not null")
        some = some.select(F.coalesce("before", F.lit("")).alias("b"), F.col("candidate").alias("c"), F.coalesce("after", F.lit("")).alias("a"), F.col("is_secret").cast("int").alias("y"))
        findings = [tuple(r) for r in some.orderBy(F.xxhash64("b", "c", "a"), "b", "c", "a").limit(fit_rows).collect()]  # bounded by fit_rows
    return train(findings or labelled_findings(), known=corpus_words(docs))


def judge(model: Model, texts: list[str | None], threshold: float = 0.5) -> list[list[tuple[int, int, float]]]:
    """For each text, the (start, end, score) of the candidates taken for secrets."""
    where, x = [], []
    for i, t in enumerate(texts):
        for a, b in candidates(t):
            where.append((i, a, b))
            x.append(features(t[max(0, a - BEFORE) : a], t[a:b], t[b : b + AFTER], model.transitions, model.dictionary))
    out: list[list[tuple[int, int, float]]] = [[] for _ in texts]
    if x:
        for (i, a, b), p in zip(where, model.trees.raw(np.array(x))):
            if p >= threshold:
                out[i].append((a, b, float(p)))
    return out


FOUND = pa.schema([("doc_id", pa.int64()), ("start_char", pa.int64()), ("end_char", pa.int64()), ("score", pa.float64())])


def secrets_in(docs: DataFrame, findings: DataFrame | list[tuple[str, str, str, int]] | None = None, threshold: float = 0.5) -> DataFrame:
    """(doc_id, start_char, end_char, score) of every secret found."""
    model = docs.sparkSession.sparkContext.broadcast(model_for(docs, findings))

    def batch(cols):
        out = {n: [] for n in FOUND.names}
        for doc, found in zip(cols["doc_id"], judge(model.value, cols["text"], threshold)):
            for row in found:
                for n, v in zip(FOUND.names, (doc, *row)):
                    out[n].append(v)
        return out

    return pick_docs(docs).mapInArrow(arrow_rows(batch, FOUND), "doc_id bigint, start_char bigint, end_char bigint, score double")


def redact(text: str, found: list[tuple[int, int, float]]) -> str:
    for a, b, _ in sorted(found, reverse=True):
        text = text[:a] + "[SECRET]" + text[b:]
    return text


def redact_secrets(docs: DataFrame, findings: DataFrame | list[tuple[str, str, str, int]] | None = None, threshold: float = 0.5) -> DataFrame:
    """`docs` with every secret replaced; n_chars follows; no row is dropped."""
    model = docs.sparkSession.sparkContext.broadcast(model_for(docs, findings))

    @F.pandas_udf("string")
    def clean(text):
        import pandas as pd

        texts = [t if isinstance(t, str) else None for t in text]
        return pd.Series([redact(t, f) if f else t for t, f in zip(texts, judge(model.value, texts, threshold))], dtype=object)

    def change(c):
        new = clean(c["text"].cast("string"))
        return ({"text": new} | ({"n_chars": F.char_length(new).cast("bigint")} if "n_chars" in c else {})), None

    return transform_rows(docs, change)
