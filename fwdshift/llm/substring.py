"""Substring dedup: maximal repeats from suffix trees that are partitioned by prefix.

Words are runs of characters between ASCII blanks. A suffix matters only if its first `min_words` words
occur elsewhere too, preceded by another word: only there a maximal repeat can begin. Which windows of
`min_words` words those are is settled by exchanging compressed sorted blocks of window hashes, a few
bytes a window, between chunks of documents and ranges of hashes, instead of rows.

The surviving suffixes, each cut where its last repeated window ends (no repeat goes on beyond), are
split by their prefix. Neighbouring suffixes mostly share the least hash among the short runs of words
inside their first `min_words` words, and suffixes of equal prefix always do. So that minimiser is the
short prefix class: the suffixes of a text that follow each other with one minimiser travel as one
segment, their common text once, compressed. Equal segments of any number of places travel as one, with a count. A class
whose distinct segments exceed `group_mb` is split by the whole prefix of `min_words` words, suffix by
suffix. Classes are dealt to groups that fit into memory. Each group's suffixes are sorted by doubled
ranks, and their common prefixes give the suffix tree: an internal node at least `min_words` deep whose
leaves are preceded by different words is a maximal repeat.

Words are compared by whole 64-bit hashes. Windows are told apart in the exchange by hashes whose width
grows with the corpus (12 bits beyond its size); a clash only lets a suffix through that the tree then
drops. The preceding word is compared by 32 bits there, so a window with two places may be missed with
odds of 1 in 4.3 billion; the tree compares it by 64.

Defined results: null texts and those of fewer than `min_words` words have no repeat; equal texts and
repeated rows are repeats of each other; repeats within one text count; a null doc_id is carried as it
is; of equal repeats all places have equal rows; an empty table gives an empty result; texts are read
whole; other columns, also of clashing names, are not looked at.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import pick_docs, staged
from .hashing import _UNPACK, cuts, flat_bytes, hashed, mix, packed, planes, unpacked, unplanes

MIN_WORDS = 50
_B = np.uint64(0x9E3779B97F4A7C15)
_INV = np.uint64(pow(0x9E3779B97F4A7C15, -1, 1 << 64))
START = 0xFFFFFFFF
BLOCKS = pa.schema([("chunk", pa.int64()), ("bucket", pa.int64()), ("n", pa.int64()), ("keys", pa.binary()), ("left", pa.binary()), ("multi", pa.binary())])
BLOCKS_DDL = "chunk bigint, bucket bigint, n bigint, keys binary, left binary, multi binary"
STATES = pa.schema([("chunk", pa.int64()), ("bucket", pa.int64()), ("state", pa.binary())])
SEGMENTS = pa.schema([("k", pa.binary()), ("g", pa.int64()), ("words", pa.binary()), ("starts", pa.binary()), ("n", pa.int64()), ("low", pa.int64()), ("high", pa.int64()), ("opens", pa.int64()), ("places", pa.list_(pa.struct([("doc_id", pa.int64()), ("begin", pa.int64())])))])
SEGMENTS_DDL = "k binary, g bigint, words binary, starts binary, n bigint, low bigint, high bigint, opens bigint, places array<struct<doc_id: bigint, begin: bigint>>"
DISTINCT = pa.schema([*[SEGMENTS.field(i) for i in range(8)], ("shift", pa.int64())])  # shift: where the first start lies in the segment that it came from
DISTINCT_DDL = "k binary, g bigint, words binary, starts binary, n bigint, low bigint, high bigint, opens bigint, shift bigint"
NODES = pa.schema([("k", pa.binary()), ("at", pa.int64()), ("n_words", pa.int64()), ("occurrences", pa.int64()), ("repeat_id", pa.int64()), ("parent_id", pa.int64())])
NODES_DDL = "k binary, at bigint, n_words bigint, occurrences bigint, repeat_id bigint, parent_id bigint"
_POWERS = [np.ones(1, np.uint64), np.ones(1, np.uint64)]


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_POWERS[0]) < n:
        for i, b in enumerate((_B, _INV)):
            _POWERS[i] = np.cumprod(np.append(np.uint64(1), np.full(n + n // 8, b)))
    return _POWERS[0][:n], _POWERS[1][:n]


class Chunk:
    """The words of several documents and their windows of n words."""

    def __init__(self, texts, n: int):
        self.data, self.offsets = flat_bytes(texts)
        self.words, self.byte = hashed(self.data, self.offsets)
        ends = np.searchsorted(self.byte, self.offsets)
        lens = np.diff(ends)
        size = len(self.words)
        up, self.down = _powers(size + 1)
        self.sums = np.append(np.uint64(0), np.cumsum(self.words * up[:size]))
        self.doc = np.repeat(np.arange(len(lens)), lens)
        self.begin = np.repeat(ends[:-1], lens)
        at = np.arange(size)
        self.pos = at[at + n <= np.repeat(ends[1:], lens)]
        self.n = n
        self.h = self.prefix(self.pos, n)
        left = np.minimum(self.words[self.pos - 1] >> np.uint64(32), np.uint64(START - 1)).astype(np.uint32) if size else np.empty(0, np.uint32)
        self.left = np.where(self.pos == self.begin[self.pos], np.uint32(START), left) if size else left

    def prefix(self, pos, k):
        """Hash of the k words from each position."""
        return mix((self.sums[pos + k] - self.sums[pos]) * self.down[pos])

    def text(self, a: int, b: int) -> bytes:
        """The words from a up to b, all of one text, as they are written."""
        stop = self.offsets[self.doc[a] + 1]
        return self.data[self.byte[a] : min(stop, self.byte[b]) if b < len(self.byte) else stop].tobytes()

    def keys(self, bits: int):
        """Distinct keys in order; for each whether it is repeated here, its preceding word (START: several, or none); the key's number for each window."""
        key = self.h >> np.uint64(64 - bits)
        order = np.argsort(key)
        s = key[order]
        first = np.flatnonzero(np.append(True, s[1:] != s[:-1])) if len(s) else np.empty(0, np.int64)
        count = np.diff(np.append(first, len(s)))
        number = np.empty(len(s), np.int64)
        number[order] = np.repeat(np.arange(len(first)), count)
        left = self.left[order]
        low, high = (np.minimum.reduceat(left, first), np.maximum.reduceat(left, first)) if len(s) else (left, left)
        return s[first], count > 1, np.where(low == high, low, np.uint32(START)), number

    def minimisers(self) -> np.ndarray:
        """For each window the least hash among the runs of a fifth of its words inside it."""
        m = max(1, self.n // 5)
        width = self.n - m + 1
        best = self.prefix(np.arange(len(self.words) - m + 1), m) if len(self.words) >= m else np.empty(0, np.uint64)
        have = 1
        while have < width:
            step = min(have, width - have)
            best = np.minimum(best[:-step], best[step:])
            have += step
        return best[self.pos]


def _ask(table: pa.Table, n: int, bits: int, buckets: int) -> pa.Table:
    """Blocks of one chunk's distinct windows, by range of hashes."""
    keys, multi, left, _ = Chunk(table.column("text"), n).keys(bits)
    at = cuts(keys, bits, buckets)
    rows = [
        (b, int(q - p), planes(keys[p:q]), left[p:q].tobytes(), packed(np.packbits(multi[p:q])))
        for b, (p, q) in enumerate(zip(at, at[1:]))
        if q > p
    ]
    chunk = table.column("chunk")[0].as_py()
    return pa.Table.from_arrays([pa.array([chunk] * len(rows), pa.int64()), *[pa.array([r[i] for r in rows], BLOCKS.field(i + 1).type) for i in range(5)]], schema=BLOCKS)


def _answer(table: pa.Table) -> pa.Table:
    """For one range of hashes: the state of each window of each block (0 single, 1 repeated, 2 repeated after different words)."""
    n = table.column("n").to_pylist()
    keys = np.concatenate([unplanes(k, m) for k, m in zip(table.column("keys").to_pylist(), n)])
    left = np.concatenate([np.frombuffer(x, np.uint32) for x in table.column("left").to_pylist()])
    multi = np.concatenate([np.unpackbits(unpacked(x, np.uint8), count=m).astype(bool) for x, m in zip(table.column("multi").to_pylist(), n)])
    order = np.argsort(keys)
    s, left = keys[order], left[order]
    first = np.flatnonzero(np.append(True, s[1:] != s[:-1]))
    count = np.diff(np.append(first, len(s)))
    low, high = np.minimum.reduceat(left, first), np.maximum.reduceat(left, first)
    again = (count > 1) | np.logical_or.reduceat(multi[order], first)
    state = np.where(again, np.where((low != high) | (high == START), 2, 1), 0).astype(np.uint8)
    out = np.empty(len(s), np.uint8)
    out[order] = np.repeat(state, count)
    ends = np.cumsum(n)
    blobs = [packed(out[e - m : e]) for e, m in zip(ends, n)]
    return pa.Table.from_arrays([table.column("chunk").combine_chunks(), table.column("bucket").combine_chunks(), pa.array(blobs, pa.binary())], schema=STATES)


def _segments(docs: pa.Table, states: pa.Table, n: int, bits: int) -> pa.Table:
    """Segments of one chunk: suffixes at which a maximal repeat can begin, those that follow each other in one prefix class together."""
    if not docs.num_rows or not states.num_rows:
        return SEGMENTS.empty_table()
    c = Chunk(docs.column("text"), n)
    *_, number = c.keys(bits)
    blobs = [b for _, b in sorted(zip(states.column("bucket").to_pylist(), states.column("state").to_pylist()))]
    state = np.concatenate([unpacked(b, np.uint8) for b in blobs])[number]
    # where each run of repeated windows ends
    again, pos = state > 0, c.pos
    stop = np.ones(len(pos), bool)
    stop[:-1] = ~(again[:-1] & again[1:] & (pos[1:] == pos[:-1] + 1))
    last = pos[np.flatnonzero(stop)][np.cumsum(np.append(0, stop[:-1]))]
    at = np.flatnonzero(state == 2)
    if not len(at):
        return SEGMENTS.empty_table()
    p, end, g = pos[at], last[at] + n, c.minimisers()[at]
    first = np.flatnonzero(np.append(True, (end[1:] != end[:-1]) | (g[1:] != g[:-1])))
    ids = docs.column("doc_id").to_pylist()
    held: dict[bytes, list] = {}
    raw = c.words.view(np.uint8)
    for a, b in zip(first.tolist(), np.append(first[1:], len(p)).tolist()):
        p0, p1 = int(p[a]), int(end[a])
        starts = (p[a:b] - p0).astype(np.uint32).tobytes()
        k = xxhash.xxh3_128_digest(raw[8 * p0 : 8 * p1].tobytes() + starts)
        if k not in held:
            held[k] = [int(g[a].view(np.int64)), packed(c.text(p0, p1)), starts, [], [], 0]
        row = held[k]
        row[3].append({"doc_id": ids[c.doc[p0]], "begin": int(p0 - c.begin[p0])})
        if p0 == c.begin[p0]:
            row[5] += 1
        else:
            row[4].append(int(c.words[p0 - 1].view(np.int64)))
    rows = [(k, g_, w, s, len(pl), min(ls, default=None), max(ls, default=None), o, pl) for k, (g_, w, s, pl, ls, o) in held.items()]
    return pa.Table.from_arrays([pa.array([r[i] for r in rows], f.type) for i, f in enumerate(SEGMENTS)], schema=SEGMENTS)


def _single(batches, n: int):
    """Segments of one start each, classed by their whole prefix of n words."""
    for b in batches:
        out = []
        for k, _, w, s, c, low, high, opens, _ in zip(*(b.column(i).to_pylist() for i in range(len(DISTINCT)))):
            body = _UNPACK.decompress(w)
            h, byte = hashed(np.frombuffer(body, np.uint8), np.array([0, len(body)]))
            for at in np.frombuffer(s, np.uint32).tolist():
                before = (low, high, opens) if at == 0 else (*[int(h[at - 1].view(np.int64))] * 2, 0)
                g = xxhash.xxh3_64_intdigest(h[at : at + n].tobytes()) - (1 << 63)
                out.append((k, g, packed(body[byte[at] :]), bytes(4), c, *before, at))
        yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in out], f.type) for i, f in enumerate(DISTINCT)], schema=DISTINCT)


def sorted_suffixes(text: np.ndarray, starts: np.ndarray, rest: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Order of the suffixes of text (0 parts segments) that begin at `starts` and have `rest` words, and how many words each shares with the one before it."""
    rank = np.unique(text, return_inverse=True)[1].astype(np.int64)
    levels, k, most = [rank], 1, int(rest.max())
    while k < most:
        pair = levels[-1] * (int(levels[-1].max()) + 1)
        pair[:-k] += levels[-1][k:]
        levels.append(np.unique(pair, return_inverse=True)[1].astype(np.int64))
        k *= 2
    order = np.argsort(levels[-1][starts], kind="stable")
    a, b = starts[order][:-1], starts[order][1:]
    same = np.zeros(len(a), np.int64)
    for level in reversed(range(len(levels))):
        x, y = a + same, b + same
        inside = (x < len(text)) & (y < len(text))
        eq = np.zeros(len(a), bool)
        eq[inside] = levels[level][x[inside]] == levels[level][y[inside]]
        same[eq] += 1 << level
    left = rest[order]
    return order, np.append(0, np.minimum(same, np.minimum(left[:-1], left[1:])))


def tree_nodes(common: list[int], lefts: list, weights: list[int], n: int):
    """Internal nodes of the tree of sorted suffixes that share common[i] words with the one before them.

    lefts: the preceding word of each (None: several, or none); weights: its number of places. Returns (depth, first
    suffix, places, parent) of each node of n words and more whose suffixes are preceded by different words - the
    parent is the nearest such node above, or -1 - and the nearest such node of each suffix, or -1.
    """
    k = len(common)
    total = np.append(0, np.cumsum(weights)).tolist()
    depths, firsts, ends, several, above, leaf = [], [], [], [], [], [-1] * k
    stack: list[list] = []  # depth, first suffix, preceding word, node
    for i in range(1, k + 1):
        c = common[i] if i < k else 0
        begin, left, child = i - 1, lefts[i - 1], -1
        if stack and stack[-1][0] > c:
            leaf[i - 1] = stack[-1][3]
        while stack and stack[-1][0] > c:
            depth, begin, before, v = stack.pop()
            left = before if before == left else None
            ends[v], several[v] = i, left is None
            if child >= 0:
                above[child] = v
            child = v
        if stack and stack[-1][0] == c:
            stack[-1][2] = stack[-1][2] if stack[-1][2] == left else None
        elif c >= n:
            stack.append([c, begin, left, len(depths)])
            for x, y in ((depths, c), (firsts, begin), (ends, 0), (several, False), (above, -1)):
                x.append(y)
        if c >= n:
            if child >= 0:
                above[child] = stack[-1][3]
            if leaf[i - 1] < 0:
                leaf[i - 1] = stack[-1][3]
    near, out = {-1: -1}, []
    for v in sorted(range(len(depths)), key=depths.__getitem__):
        if several[v]:
            near[v] = len(out)
            out.append((depths[v], firsts[v], total[ends[v]] - total[firsts[v]], near[above[v]]))
        else:
            near[v] = near[above[v]]
    return out, [near[v] for v in leaf]


def _repeats(table: pa.Table, n: int) -> pa.Table:
    """Each suffix of one group with the longest maximal repeat that begins there; repeats at whose every place a longer one begins follow at one of their suffixes."""
    k, shift, count = (table.column(c).to_pylist() for c in ("k", "shift", "n"))
    data, offsets = flat_bytes([_UNPACK.decompress(w) for w in table.column("words").to_pylist()])
    h, byte = hashed(data, offsets)
    ends = np.searchsorted(byte, offsets)
    sizes = np.diff(ends)
    text = np.insert(h, ends[1:], np.uint64(0))
    base = ends[:-1] + np.arange(len(sizes))
    own = [np.frombuffer(s, np.uint32).astype(np.int64) for s in table.column("starts").to_pylist()]
    seg = np.repeat(np.arange(len(own)), [len(s) for s in own])
    at = np.concatenate(own)
    starts, rest = base[seg] + at, sizes[seg] - at
    order, common = sorted_suffixes(text, starts, rest)
    outside = [None if o or a != b else a for o, a, b in zip(*(table.column(c).to_pylist() for c in ("opens", "low", "high")))]
    before = text.view(np.int64)[starts - 1]
    # a suffix of several places is a node of its own length: it comes twice
    places = np.array(count)[seg[order]]
    twice = np.where(places > 1, 2, 1)
    leaf = np.repeat(np.arange(len(order)), twice)
    second = np.append(False, leaf[1:] == leaf[:-1])
    shares = np.where(second, rest[order][leaf], common[leaf])
    weights = np.where(second, places[leaf] - 1, 1)
    lefts = [outside[seg[j]] if at[j] == 0 else int(before[j]) for j in order.tolist()]
    nodes, near = tree_nodes(shares.tolist(), [lefts[i] for i in leaf.tolist()], weights.tolist(), n)
    first_of = [order[leaf[f]] for _, f, _, _ in nodes]
    names = [xxhash.xxh3_64_intdigest(text[starts[j] : starts[j] + d].tobytes()) - (1 << 63) for j, (d, *_) in zip(first_of, nodes)]
    hit = [(int(order[leaf[i]]), v) for i, v in enumerate(near) if v >= 0 and not second[i]]
    hit += [(int(first_of[v]), v) for v in sorted(set(range(len(nodes))) - {v for _, v in hit})]
    rows = [(k[seg[j]], shift[seg[j]] + int(at[j]), nodes[v][0], nodes[v][2], names[v], names[nodes[v][3]] if nodes[v][3] >= 0 else None) for j, v in hit]
    return pa.Table.from_arrays([pa.array([r[i] for r in rows], f.type) for i, f in enumerate(NODES)], schema=NODES)


def repeats(docs: DataFrame, min_words: int = MIN_WORDS, chunk_mb: float = 2.0, range_windows: int = 600_000, group_mb: float = 4.0) -> DataFrame:
    """(doc_id, start_word, n_words, occurrences, repeat_id, parent_id): where maximal repeats begin, each with the longest one there.

    `occurrences` counts the places of that repeat. `parent_id` is the longest maximal repeat that it begins
    with (null: none); one at whose every place a longer one begins has rows for some place of its own, so all
    maximal repeats are listed and the rows of a place's repeat, its parent and so on give all that begin there.
    """
    spark = docs.sparkSession
    texts = pick_docs(docs).where("text is not null")
    chars = texts.agg(F.sum(F.char_length("text").cast("bigint"))).first()[0] or 0
    chunks = max(1, math.ceil(chars / (chunk_mb * 1e6)))
    size = max(2, chars // 5)
    bits = min(62, math.ceil(math.log2(size)) + 12)
    buckets = max(1, math.ceil(size / range_windows))
    parts = max(math.ceil(chunks / 16), int(spark.conf.get("spark.sql.shuffle.partitions")))  # several chunks a partition, one in memory at a time
    keyed = texts.withColumn("chunk", F.pmod(F.xxhash64("text", "doc_id"), F.lit(chunks))).repartition(parts, "chunk")
    asked = keyed.groupBy("chunk").applyInArrow(lambda t: _ask(t, min_words, bits, buckets), BLOCKS_DDL)
    answered = asked.groupBy("bucket").applyInArrow(_answer, "chunk bigint, bucket bigint, state binary")
    found = keyed.groupBy("chunk").cogroup(answered.groupBy("chunk")).applyInArrow(lambda d, s: _segments(d, s, min_words, bits), SEGMENTS_DDL)
    segments = staged(found, "repeat-segments", clean=True)
    one = lambda c: F.first(c).alias(c)
    distinct = segments.groupBy("k").agg(one("g"), one("words"), one("starts"), F.sum("n").alias("n"), F.min("low").alias("low"), F.max("high").alias("high"), F.sum("opens").alias("opens"))
    distinct = staged(distinct.withColumn("shift", F.lit(0).cast("bigint")), "repeat-distinct")
    size = F.length("words") + F.length("starts") + 64
    # classes that are too large by their short prefix go by the whole one
    volume = distinct.groupBy("g").agg(F.sum(size).alias("bytes"))
    large = staged(volume.where(F.col("bytes") > group_mb * 1e6).select("g"), "repeat-large")
    dealt = lambda df: df.withColumn("group", F.pmod("g", F.lit(max(1, math.ceil((df.agg(F.sum(size)).first()[0] or 0) / (group_mb * 5e5))))))
    tree = lambda df: dealt(df).groupBy("group").applyInArrow(lambda t: _repeats(t.drop_columns("group"), min_words), NODES_DDL)
    if large.isEmpty():
        nodes = tree(distinct)
    else:
        single = staged(distinct.join(large, "g", "left_semi").select(*DISTINCT.names).mapInArrow(lambda b: _single(b, min_words), DISTINCT_DDL), "repeat-single")
        nodes = tree(distinct.join(large, "g", "left_anti")).unionByName(tree(single))
    places = segments.select("k", F.explode("places").alias("p"))
    return places.join(nodes, "k").select("p.doc_id", (F.col("p.begin") + F.col("at")).alias("start_word"), "n_words", "occurrences", "repeat_id", "parent_id")
