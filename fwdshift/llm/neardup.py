"""Near duplicates: improved consistent weighted sampling over TF-IDF shingles, banded, then verified.

Shingles are pairs of neighbouring words (runs of letters and digits, lower case). A shingle weighs
(1 + ln tf) times its inverse document frequency log2(1 + N / df), in eighths of a bit, where df is its
exact frequency over all N documents, at least `SMOOTH` (so that what a few copies change doesn't
outweigh what they share). Frequencies are exchanged between chunks of documents and ranges of
shingle hashes as compressed sorted blocks, a few bytes a distinct shingle of a chunk; so the table of
frequencies is never gathered anywhere, whatever its size. Hashes have 14 bits beyond the corpus' size
(48 at most), so one shingle in 16,384 shares its frequency with another.

Each text gets `bands` x `rows` consistent weighted samples, at weights rounded to an eighth of an octave.
Texts that agree in a whole band are candidates: all pairs of each bucket, whatever its size. Candidates
are verified by their weighted Jaccard similarity at full weights; a pair whose texts are already connected by
verified pairs needs no check. So every text is first verified with the bucket's first one and the one
before it. Buckets that still hold several groups are then cut into blocks of texts, and all pairs of
blocks are compared beside each other, which bounds a task whatever the bucket's size. Connected texts
form a group, of which the row of least doc_id stays.

Defined results: null texts are in no group and always stay; equal texts (the empty one too) are exact
copies whether or not they have words; of rows equal in doc_id and text one stays; a null doc_id
orders after all others; equal similarities don't matter, as groups are what is connected; an empty table
gives an empty result; texts are read whole; other columns, also of clashing names, pass through.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import arrow_rows, pick_docs, positional, staged
from .hashing import LETTERS, cuts, mix, packed, planes, unpacked, unplanes, words

SMOOTH, BANDS, ROWS, THRESHOLD = 8, 25, 4, 0.55  # a pair at the threshold shares a band with odds of 0.909
CELL_MB = 1.0  # vectors of a block of a bucket
KEY_BITS = 48
EDGES = pa.schema([("a", pa.binary()), ("b", pa.binary()), ("sim", pa.float64())])
BLOCKS = pa.schema([("chunk", pa.int64()), ("bucket", pa.int64()), ("n", pa.int64()), ("keys", pa.binary()), ("df", pa.binary())])
BLOCKS_DDL = "chunk bigint, bucket bigint, n bigint, keys binary, df binary"
CODES = pa.schema([("chunk", pa.int64()), ("bucket", pa.int64()), ("codes", pa.binary())])
SIGNED = pa.schema([("k", pa.binary()), ("doc_id", pa.int64()), ("h", pa.list_(pa.int64())), ("v", pa.binary())])
_SLOTS, _STEPS, _LEVELS = 15, 8, 100  # levels of weight: eighths of an octave from 1/8 on
_A, _B = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)


def shingles(texts, bits: int = KEY_BITS) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(key, text number, tf) of the distinct shingles of each text, by key and then by text."""
    h, at = words(texts, LETTERS)
    n = np.diff(at)
    doc = np.repeat(np.arange(len(n), dtype=np.uint64), n)
    pair = np.flatnonzero(doc[:-1] == doc[1:])
    lone = np.flatnonzero(n == 1)
    s = np.concatenate([mix(h[pair] * _A + h[pair + 1] * _B), mix(h[at[lone]] * _A)]) >> np.uint64(64 - bits)
    d = np.concatenate([doc[pair], lone.astype(np.uint64)])
    if len(n) <= 1 << 16:
        s = np.sort(s << np.uint64(16) | d)
        s, d = s >> np.uint64(16), s & np.uint64(0xFFFF)
    else:
        order = np.lexsort((d, s))
        s, d = s[order], d[order]
    at = np.flatnonzero(np.append(True, (s[1:] != s[:-1]) | (d[1:] != d[:-1]))) if len(s) else np.empty(0, np.int64)
    return s[at], d[at].astype(np.int64), np.diff(np.append(at, len(s)))


def idf_codes(df: np.ndarray, n: int) -> np.ndarray:
    """Inverse document frequencies in eighths of a bit, from 1 to 255."""
    return np.clip(np.rint(8 * np.log2(1 + n / np.maximum(df, SMOOTH))), 1, 255).astype(np.uint8)


def weigh(tf: np.ndarray, codes: np.ndarray) -> np.ndarray:
    return ((1 + np.log(tf)) * (codes / 8)).astype(np.float32)


class Sampler:
    """Consistent weighted samples; the random draws of (shingle, sample) come from seeded tables by hash."""

    def __init__(self, samples: int, seed: int = 5):
        r = np.random.default_rng(seed)
        size = 1 << _SLOTS
        self.r, c, self.beta = r.gamma(2, 1, size), r.gamma(2, 1, size), r.random(size)
        self.base = np.log(c) + self.r * self.beta - self.r
        self.odd = r.integers(0, 2**31, samples, dtype=np.uint32) * np.uint32(2) + np.uint32(1)
        self.cost = np.zeros((_LEVELS, size), np.float32)
        self.known = np.zeros(_LEVELS, bool)

    def __call__(self, key: np.ndarray, w: np.ndarray) -> np.ndarray:
        """One 64-bit sample for each of the samples: the chosen shingle with its step. key in rising order."""
        level = np.clip(np.rint(_STEPS * np.log2(w)) + 3 * _STEPS, 0, _LEVELS - 1).astype(np.int64)
        for x in np.unique(level):
            if not self.known[x]:
                self.cost[x] = self.base - self.r * np.floor((x / _STEPS - 3) * math.log(2) / self.r + self.beta)
                self.known[x] = True
        mixed = (mix(key * _B) >> np.uint64(32)).astype(np.uint32)
        k = len(self.odd)
        rows, best, who = np.arange(k), np.full(k, np.inf, np.float32), np.zeros(k, np.int64)
        for a in range(0, len(key), 2048):
            at = ((mixed[None, a : a + 2048] * self.odd[:, None]) >> np.uint32(32 - _SLOTS)).astype(np.intp)
            at += level[a : a + 2048] << _SLOTS
            cost = self.cost.take(at)
            i = cost.argmin(1)
            v = cost[rows, i]
            less = v < best  # equal costs go to the lesser key
            best, who = np.where(less, v, best), np.where(less, a + i, who)
        slot = ((mixed[who] * self.odd) >> np.uint32(32 - _SLOTS)).astype(np.intp)
        step = np.floor((level[who] / _STEPS - 3) * math.log(2) / self.r[slot] + self.beta[slot]).astype(np.int64)
        return mix(key[who] + step.view(np.uint64) * _A)


def bands_of(samples: np.ndarray, bands: int, rows: int) -> np.ndarray:
    s = samples.reshape(bands, rows)
    out = np.arange(1, bands + 1, dtype=np.uint64) * _B
    for j in range(rows):
        out = mix(out * _A + s[:, j])
    return out


def weighted_jaccard(ha, wa, hb, wb) -> float:
    """Sum of minima over sum of maxima of the weights."""
    _, i, j = np.intersect1d(ha, hb, assume_unique=True, return_indices=True)
    low = np.minimum(wa[i], wb[j]).sum(dtype=float)
    high = wa.sum(dtype=float) + wb.sum(dtype=float) - low
    return float(low / high) if high else 0.0


def _ask(table: pa.Table, bits: int, buckets: int) -> pa.Table:
    """Blocks of one chunk's distinct shingles with the number of its documents that have each, by range of keys."""
    key, _, _ = shingles(table.column("text"), bits)
    first = np.flatnonzero(np.append(True, key[1:] != key[:-1])) if len(key) else np.empty(0, np.int64)
    df, key = np.diff(np.append(first, len(key))).astype(np.uint32), key[first]
    at = cuts(key, bits, buckets)
    rows = [(b, int(q - p), planes(key[p:q]), packed(df[p:q])) for b, (p, q) in enumerate(zip(at, at[1:])) if q > p]
    chunk = table.column("chunk")[0].as_py()
    return pa.Table.from_arrays([pa.array([chunk] * len(rows), pa.int64()), *[pa.array([r[i] for r in rows], BLOCKS.field(i + 1).type) for i in range(4)]], schema=BLOCKS)


def frequencies(keys: list[np.ndarray], dfs: list[np.ndarray]) -> list[np.ndarray]:
    """For each block's keys the sum of their document frequencies over all blocks."""
    all_keys, all_df = np.concatenate(keys), np.concatenate(dfs).astype(np.int64)
    order = np.argsort(all_keys)
    s = all_keys[order]
    first = np.flatnonzero(np.append(True, s[1:] != s[:-1]))
    total = np.repeat(np.add.reduceat(all_df[order], first), np.diff(np.append(first, len(s))))
    out = np.empty(len(s), np.int64)
    out[order] = total
    return np.split(out, np.cumsum([len(k) for k in keys])[:-1])


def _answer(table: pa.Table, n: int) -> pa.Table:
    """For one range of keys: the code of each shingle of each block."""
    sizes = table.column("n").to_pylist()
    keys = [unplanes(k, m) for k, m in zip(table.column("keys").to_pylist(), sizes)]
    found = frequencies(keys, [unpacked(x, np.uint32) for x in table.column("df").to_pylist()])
    blobs = [packed(idf_codes(f, n)) for f in found]
    return pa.Table.from_arrays([table.column("chunk").combine_chunks(), table.column("bucket").combine_chunks(), pa.array(blobs, pa.binary())], schema=CODES)


def vectors_of(texts, codes: np.ndarray, bits: int) -> list[tuple[np.ndarray, np.ndarray]]:
    """(keys, weights) of each text; codes: by distinct key of all the texts, in order."""
    key, doc, tf = shingles(texts, bits)
    number = np.cumsum(np.append(False, key[1:] != key[:-1])) if len(key) else np.empty(0, np.int64)
    w = weigh(tf, codes[number])
    order = np.argsort(doc.astype(np.uint16) if len(texts) <= 1 << 16 else doc, kind="stable")
    ends = np.cumsum(np.bincount(doc, minlength=len(texts)))
    key, w = key[order], w[order]
    return [(key[a:b], w[a:b]) for a, b in zip(np.append(0, ends[:-1]), ends)]


def _pack(key: np.ndarray, w: np.ndarray) -> bytes:
    d = np.diff(key, prepend=np.uint64(0)).view(np.uint8).reshape(-1, 8)[:, : KEY_BITS // 8].T
    return packed(np.concatenate([d.ravel(), w.view(np.uint8).reshape(-1, 4).T.ravel()]))


def _unpack(v: bytes) -> tuple[np.ndarray, np.ndarray]:
    raw = unpacked(v, np.uint8)
    width = KEY_BITS // 8
    n = len(raw) // (width + 4)
    d = np.zeros((n, 8), np.uint8)
    d[:, :width] = raw[: n * width].reshape(width, n).T
    return np.cumsum(d.reshape(-1).view(np.uint64)), np.ascontiguousarray(raw[n * width :].reshape(4, n).T).reshape(-1).view(np.float32)


def _signed(docs: pa.Table, codes: pa.Table, bits: int, sampler: Sampler, bands: int, rows: int) -> pa.Table:
    """Bands and vector of each text of one chunk; neither where it has no word."""
    blobs = [b for _, b in sorted(zip(codes.column("bucket").to_pylist(), codes.column("codes").to_pylist()))]
    code = np.concatenate([unpacked(b, np.uint8) for b in blobs]) if blobs else np.empty(0, np.uint8)
    h, v = [], []
    for key, w in vectors_of(docs.column("text"), code, bits):
        h.append(bands_of(sampler(key, w), bands, rows).view(np.int64) if len(key) else None)
        v.append(_pack(key, w) if len(key) else None)
    k, ids = (docs.column(c).combine_chunks() if docs.num_rows else pa.array([], SIGNED.field(c).type) for c in ("k", "doc_id"))
    return pa.Table.from_arrays([k, ids, pa.array(h, SIGNED.field("h").type), pa.array(v, pa.binary())], schema=SIGNED)


def signatures(docs: DataFrame, bands: int = BANDS, rows: int = ROWS, chunk_mb: float = 4.0, range_keys: int = 1_000_000) -> DataFrame:
    """(k, doc_id, h, v) of every text: digest, band hashes, packed vector."""
    spark = docs.sparkSession
    texts = pick_docs(docs).where("text is not null").select("doc_id", "text", F.unhex(F.md5("text")).alias("k"))
    n, chars = texts.agg(F.count("*"), F.sum(F.char_length("text").cast("bigint"))).first()
    chunks = max(1, math.ceil((chars or 0) / (chunk_mb * 1e6)))
    size = max(2, (chars or 0) // 5)
    bits, buckets = min(KEY_BITS, math.ceil(math.log2(size)) + 14), max(1, math.ceil(size / range_keys))
    parts = max(math.ceil(chunks / 16), int(spark.conf.get("spark.sql.shuffle.partitions")))  # several chunks a partition, one in memory at a time
    # letters' case goes here; the digest is of the text as it is
    keyed = texts.withColumn("chunk", F.pmod(F.xxhash64("text", "doc_id"), F.lit(chunks))).withColumn("text", F.lower("text")).repartition(parts, "chunk")
    asked = keyed.groupBy("chunk").applyInArrow(lambda t: _ask(t, bits, buckets), BLOCKS_DDL)
    answered = asked.groupBy("bucket").applyInArrow(lambda t: _answer(t, n), "chunk bigint, bucket bigint, codes binary")
    sampler = spark.sparkContext.broadcast(Sampler(bands * rows))  # of fixed size
    run = lambda d, c: _signed(d, c, bits, sampler.value, bands, rows)
    out = keyed.groupBy("chunk").cogroup(answered.groupBy("chunk")).applyInArrow(run, "k binary, doc_id bigint, h array<bigint>, v binary")
    return staged(out, "neardup-signed", clean=True)


def components(edges: DataFrame) -> DataFrame:
    """(node, root) for the nodes of the undirected edges (a, b): root is the least node connected.

    Alternates two contractions until nothing changes: every node's larger neighbours, then its
    smaller ones, are tied to the least neighbour. Rounds grow with the logarithm of the longest path.
    """
    e = staged(edges.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u <> v").distinct(), "edges")
    state = None
    while True:
        both = e.unionByName(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u")
        e = staged(small.where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(low.withColumnRenamed("m", "v")).distinct(), "edges")
        r = e.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if (r[0], r[1]) == state:
            break
        state = (r[0], r[1])
    return e.select(F.col("u").alias("node"), F.col("v").alias("root")).unionByName(e.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct())


def joined_roots(roots: DataFrame, edges: DataFrame) -> DataFrame:
    """(node, root) after more edges (a, b): only the groups that they connect are walked again."""
    label = lambda side: roots.select(F.col("node").alias(side), F.col("root").alias(f"r{side}"))
    e = edges.select("a", "b").join(label("a"), "a", "left").join(label("b"), "b", "left").select(F.coalesce("ra", "a").alias("a"), F.coalesce("rb", "b").alias("b"))
    up = staged(components(e), "neardup-up")
    moved = roots.join(up.toDF("root", "top"), "root", "left").select("node", F.coalesce("top", "root").alias("root"))
    return staged(moved.unionByName(up.join(roots, "node", "left_anti").select("node", "root")), "neardup-roots")


def _similarity(pairs: DataFrame, vectors: DataFrame) -> DataFrame:
    """(a, b, sim) of pairs(a, b)."""
    both = pairs.join(vectors.select(F.col("k").alias("a"), F.col("v").alias("va")), "a").join(vectors.select(F.col("k").alias("b"), F.col("v").alias("vb")), "b")
    score = arrow_rows(lambda c: {"a": c["a"], "b": c["b"], "sim": [weighted_jaccard(*_unpack(x), *_unpack(y)) for x, y in zip(c["va"], c["vb"])]}, EDGES)
    return both.select("a", "b", "va", "vb").mapInArrow(score, "a binary, b binary, sim double")


def _across(table: pa.Table, threshold: float) -> pa.Table:
    """Verified pairs of two blocks of a bucket (or of one with itself) that connect groups not connected so far."""
    keys, side = table.column("k").to_pylist(), table.column("block").to_numpy()
    vectors = [_unpack(v) for v in table.column("v").to_pylist()]
    group = np.unique(table.column("root").to_numpy(zero_copy_only=False), return_inverse=True)[1]
    one = np.flatnonzero(side == table.column("i")[0].as_py())
    two = np.flatnonzero(side == table.column("j")[0].as_py())
    out = []
    if len(one) and len(two):
        ids, local = np.unique(np.concatenate([vectors[y][0] for y in two]), return_inverse=True)
        flat = np.concatenate([vectors[y][1] for y in two])
        begins = np.append(0, np.cumsum([len(vectors[y][0]) for y in two])[:-1])
        total = np.add.reduceat(flat, begins, dtype=float)
        for x in one:
            other = group[two] != group[x]
            if not other.any():
                continue
            h, w = vectors[x]
            at = np.minimum(np.searchsorted(ids, h), len(ids) - 1)
            own = np.zeros(len(ids), np.float32)
            own[at[ids[at] == h]] = w[ids[at] == h]
            low = np.add.reduceat(np.minimum(own[local], flat), begins, dtype=float)
            sim = low / (w.sum(dtype=float) + total - low)
            for y in np.flatnonzero(other & (sim >= threshold)):
                if group[two[y]] != group[x]:
                    group[group == group[two[y]]] = group[x]
                    out.append((keys[x], keys[two[y]], float(sim[y])))
    return pa.Table.from_arrays([pa.array([r[c] for r in out], EDGES.field(c).type) for c in range(3)], schema=EDGES)


def _mixed_edges(buckets: DataFrame, roots: DataFrame, vectors: DataFrame, threshold: float, cell_mb: float) -> DataFrame:
    """(a, b, sim) that decides all pairs across groups in the buckets (h, k, m) of four texts and more; smaller ones are decided."""
    held = buckets.where("m > 3").select("h", "k", "m").join(roots.withColumnRenamed("node", "k"), "k", "left").withColumn("root", F.coalesce("root", "k"))
    held = staged(held, "neardup-held")
    # buckets of the same texts count once
    mixed = held.groupBy("h", "m").agg(F.min("root").alias("low"), F.max("root").alias("high"), F.bit_xor(F.xxhash64("k")).alias("x"), F.bit_xor(F.xxhash64("k", F.lit(1))).alias("y"))
    mixed = mixed.where("low <> high").groupBy("m", "x", "y").agg(F.min("h").alias("h")).select("h")
    rows = held.select("h", "k", "root").join(mixed, "h").join(vectors, "k")
    size = "cast(floor(sum(length(v)) over (partition by h{}) / {}) as int)"
    order = " order by root, k rows between unbounded preceding and current row"
    rows = rows.selectExpr("h", "k", "root", "v", f"{size.format(order, cell_mb * 1e6)} as block", f"{size.format('', cell_mb * 1e6)} as last")
    cells = rows.selectExpr("h", "k", "root", "v", "block", "explode(sequence(0, last)) as c").selectExpr("h", "k", "root", "v", "block", "least(block, c) as i", "greatest(block, c) as j")
    return cells.groupBy("h", "i", "j").applyInArrow(lambda t: _across(t, threshold), "a binary, b binary, sim double")


def groups(docs: DataFrame, threshold: float = THRESHOLD, bands: int = BANDS, rows: int = ROWS, cell_mb: float = CELL_MB, **chunking) -> DataFrame:
    """One row for each distinct text: k (digest), root (of its group), sim (to the kept text), first_id, copies, copies_of_first, size, kept_id and kept_k of the group."""
    signed = signatures(docs, bands, rows, **chunking)
    texts = signed.groupBy("k").agg(F.min("doc_id").alias("first_id"), F.count("*").alias("copies"))
    own = signed.select("k", "h").dropDuplicates(["k"]).select("k", F.explode("h").alias("h"))  # a band's number is part of its hash
    order = "partition by h order by k"
    linked = own.select("h", "k", *[F.expr(e).alias(n) for n, e in (("lead", f"first(k) over ({order} rows between unbounded preceding and current row)"), ("prev", f"lag(k) over ({order})"), ("m", "count(*) over (partition by h)"))])
    linked = staged(linked.where("m > 1"), "neardup-buckets")
    pairs = staged(linked.where("prev is not null").selectExpr("stack(2, lead, k, prev, k) as (a, b)").distinct(), "neardup-pairs")
    wanted = pairs.select(F.col("a").alias("k")).unionByName(pairs.select(F.col("b").alias("k"))).distinct()
    # grows with the data: never broadcast
    vectors = staged(signed.select("k", "v").join(wanted.hint("merge"), "k", "left_semi").dropDuplicates(["k"]), "neardup-vectors")
    edges = staged(_similarity(pairs.groupBy("b").agg(F.min("a").alias("a")).select("a", "b"), vectors).where(F.col("sim") >= threshold), "neardup-edges")
    roots = staged(components(edges), "neardup-roots")
    label = lambda side: roots.select(F.col("node").alias(side), F.col("root").alias(f"r{side}"))
    rest = pairs.join(label("a"), "a", "left").join(label("b"), "b", "left").where("ra is null or rb is null or ra <> rb").select("a", "b")
    rest = rest.join(pairs.groupBy("b").agg(F.min("a").alias("a")), ["a", "b"], "left_anti")
    more = staged(_similarity(rest, vectors).where(F.col("sim") >= threshold), "neardup-edges")
    if not more.isEmpty():
        roots = joined_roots(roots, more)
    more = staged(_mixed_edges(linked, roots, vectors, threshold, cell_mb), "neardup-edges")
    if not more.isEmpty():
        roots = joined_roots(roots, more)
    firsts = signed.select("k", "doc_id").join(texts.select("k", "first_id"), "k").where("doc_id <=> first_id").groupBy("k").agg(F.count("*").alias("copies_of_first"))
    all_texts = texts.join(firsts, "k").join(roots.withColumnRenamed("node", "k"), "k", "left").withColumn("root", F.coalesce("root", "k"))
    all_texts = staged(all_texts, "neardup-texts")
    lead = all_texts.groupBy("root").agg(
        F.min_by(F.struct("first_id", "k"), F.struct(F.col("first_id").isNull(), "first_id", "k")).alias("kept"), F.sum("copies").alias("size")
    )
    found = all_texts.join(lead, "root").select(
        "k", "root", "first_id", "copies", "copies_of_first", "size", F.col("kept.first_id").alias("kept_id"), F.col("kept.k").alias("kept_k")
    )
    found = staged(found, "neardup-groups")
    sim = _similarity(found.where("k <> kept_k").select(F.col("kept_k").alias("a"), F.col("k").alias("b")), vectors).select(F.col("b").alias("k"), "sim")
    return found.join(sim, "k", "left").withColumn("sim", F.coalesce("sim", F.lit(1.0)))


def near_duplicates(docs: DataFrame, threshold: float = THRESHOLD, bands: int = BANDS, rows: int = ROWS) -> DataFrame:
    """(doc_id, kept_id, similarity) of every row in a group of two or more; kept_id is the group's least doc_id.

    similarity is the one to the kept text (1 for its exact copies); under the threshold where only
    texts between connect the two.
    """
    g = groups(docs, threshold, bands, rows).where("size > 1")
    keyed = pick_docs(docs).where("text is not null").select("doc_id", F.unhex(F.md5("text")).alias("k"))
    return keyed.join(g, "k").select("doc_id", "kept_id", F.col("sim").alias("similarity"))


def drop_near_duplicates(docs: DataFrame, threshold: float = THRESHOLD, bands: int = BANDS, rows: int = ROWS) -> DataFrame:
    """`docs` with one document of each group; all columns stay."""
    kept = staged(groups(docs, threshold, bands, rows).where("k = kept_k").select("k", F.col("first_id").alias("keep_id"), "copies_of_first"), "neardup-kept")
    names = list(docs.columns)
    at = {n: next((i for i, c in enumerate(names) if c == n), next((i for i, c in enumerate(names) if c.lower() == n), None)) for n in ("doc_id", "text")}
    flat = positional(docs)
    cols = flat.columns
    doc_id, text = F.col(f"c{at['doc_id']}").cast("bigint"), F.col(f"c{at['text']}").cast("string")
    found = flat.withColumn("k", F.unhex(F.md5(text))).join(kept, "k").where(doc_id.eqNullSafe(F.col("keep_id")))
    # rows equal in doc_id and text are rare; only those pay for a shuffle of whole rows
    single = found.where("copies_of_first = 1").select(*cols)
    several = found.where("copies_of_first > 1").dropDuplicates(["k"]).select(*cols)
    nulls = flat.where(text.isNull())
    return single.unionByName(several).unionByName(nulls).toDF(*names)
