"""Best-fit packing with certified bin counts.

Documents are cut into pieces of at most `capacity` tokens; a full piece is a bin by itself, the rest
is packed. Documents are spread over partitions by hash; each partition packs its remainders by
best-fit decreasing and gets a lower bound on its bins from dual feasible functions: rounding
functions that never let a full bin exceed 1. Where the bound equals the bin count the packing is
certified optimal. Partitions with a gap exchange documents: they are dealt anew over as many
partitions by another hash and packed again; the better of both packings stays. A single partition with a gap exchanges with a
certified one. That is repeated until no gap is left or a round gains nothing.

Only (doc_id, tokens) rows move; partitions hold about `per_partition` documents at any size of the
corpus, and the driver sees sums only.

Defined results: a null or empty text has one row with piece 0, 0 tokens and no bin; repeated rows are
packed each for itself; equal lengths go by doc_id; an empty table gives an empty result; texts are counted whole;
other columns, also of clashing names, are not looked at.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import pick_docs, staged

CAPACITY = 2048
PACKED = "doc_id bigint, piece bigint, tokens bigint, bin_id string, bin_offset bigint, total bigint, last boolean, part bigint, bins bigint, bound bigint"


def best_fit_decreasing(sizes: list[int], capacity: int) -> tuple[list[int], list[int], int]:
    """For sizes in falling order: the bin and the offset of each, and the number of bins."""
    open_by_rest: list[list[int]] = [[] for _ in range(capacity + 1)]
    mask, bins = 0, 0
    at, offset = [], []
    for s in sizes:
        fits = mask >> s
        if fits:
            rest = s + (fits & -fits).bit_length() - 1
            b = open_by_rest[rest].pop()
            if not open_by_rest[rest]:
                mask &= ~(1 << rest)
        else:
            rest, b, bins = capacity, bins, bins + 1
        at.append(b)
        offset.append(capacity - rest)
        open_by_rest[rest - s].append(b)
        mask |= 1 << (rest - s)
    return at, offset, bins


def lower_bound(sizes: np.ndarray, capacity: int, steps: int = 32) -> int:
    """The best of several dual feasible functions, rounded up. All in integers."""
    x = np.sort(np.asarray(sizes, np.int64))
    if not len(x):
        return 0
    total = np.append(0, np.cumsum(x))
    best = -(-int(total[-1]) // capacity)
    # threshold functions: items over capacity - a count whole, those under a not at all, the rest by size
    a = np.unique(np.append(x[x * 2 <= capacity], 0))
    big = np.searchsorted(x, capacity - a, side="right")
    low = np.searchsorted(x, a, side="left")
    best = max(best, int((len(x) - big + -(-(total[big] - total[low]) // capacity)).max()))
    # halves: everything over capacity / 2 needs its own bin
    best = max(best, int((x * 2 > capacity).sum()))
    # rounding functions: (k + 1) x / capacity rounded down to k-ths, unless whole
    for k in range(1, steps + 1):
        q, r = np.divmod((k + 1) * x, capacity)
        # in units of 1 / (k (k + 1)): q / k, or x / capacity = q / (k + 1) where it is whole
        best = max(best, -(-int(np.where(r == 0, q * k, q * (k + 1)).sum()) // (k * (k + 1))))
    return best


def pack_partition(docs: pd.DataFrame, part: int, tag: str, capacity: int) -> pd.DataFrame:
    """Pack whole documents (doc_id, tokens): full pieces alone, remainders by best-fit decreasing."""
    d = docs.sort_values(["tokens", "doc_id"], ascending=[False, True], kind="stable", na_position="last")
    ids, tokens = d["doc_id"].to_numpy(object), d["tokens"].to_numpy(np.int64)
    full, rest = tokens // capacity, tokens % capacity
    order = np.argsort(-rest, kind="stable")
    order = order[rest[order] > 0]
    at, offset, bins = best_fit_decreasing(rest[order].tolist(), capacity)
    bound = lower_bound(rest[order], capacity)
    which = np.repeat(np.arange(len(ids)), full)
    piece = np.arange(len(which)) - np.repeat(np.append(0, np.cumsum(full)[:-1]), full) if len(ids) else which
    none = np.flatnonzero(tokens == 0)
    out = pd.DataFrame(
        {
            "doc_id": pd.array(np.concatenate([ids[which], ids[order], ids[none]]), dtype="Int64"),
            "piece": np.concatenate([piece, full[order], np.zeros(len(none), np.int64)]),
            "tokens": np.concatenate([np.full(len(which), capacity), rest[order], np.zeros(len(none), np.int64)]),
            "bin_id": [f"{tag}-{part}-f{i}" for i in range(len(which))] + [f"{tag}-{part}-{b}" for b in at] + [None] * len(none),
            "bin_offset": np.concatenate([np.zeros(len(which), np.int64), np.array(offset, np.int64), np.zeros(len(none), np.int64)]),
        }
    )
    # each document's own row, to deal it anew: its remainder, or its last full piece where there is none
    ends = np.concatenate([(piece == full[which] - 1) & (rest[which] == 0), np.ones(len(order) + len(none), bool)])
    out["total"], out["last"] = np.concatenate([tokens[which], tokens[order], tokens[none]]), ends
    return out.assign(part=part, bins=bins + len(which), bound=bound + len(which))


def _pack(items: DataFrame, parts: int, tag: str, capacity: int, label: str) -> DataFrame:
    spread = items.withColumn("part", F.pmod(F.xxhash64("doc_id", "tokens", F.lit(tag)), F.lit(parts)))
    run = lambda key, pdf: pack_partition(pdf, int(key[0]), tag, capacity)
    return staged(spread.groupBy("part").applyInPandas(run, PACKED), label)


def _sums(packed: DataFrame) -> tuple[int, int, int]:
    """Bins, bins in partitions with a gap, and how many such partitions: three numbers."""
    per = packed.groupBy("part").agg(F.max("bins").alias("bins"), F.max("bound").alias("bound"))
    r = per.agg(F.sum("bins"), F.sum(F.when(F.col("bins") > F.col("bound"), F.col("bins"))), F.count(F.when(F.col("bins") > F.col("bound"), 1))).first()
    return int(r[0] or 0), int(r[1] or 0), int(r[2])


def words(text: Column) -> Column:
    """Runs of non-blank characters. For text without blanks pack by another count, such as op7's."""
    return F.regexp_count(text, F.lit(r"\S+"))


def pack(docs: DataFrame, capacity: int = CAPACITY, per_partition: int = 20_000, count: Callable[[Column], Column] = words) -> DataFrame:
    """(doc_id, piece, tokens, bin_id, bin_offset, certified) of every piece of every document.

    `count` gives the tokens of a text; `certified` tells that the partition's bin count is proven minimal.
    """
    items = pick_docs(docs).select("doc_id", F.coalesce(count(F.col("text")), F.lit(0)).cast("bigint").alias("tokens"))
    items = staged(items, "pack-items")
    parts = max(1, -(-items.count() // per_partition))
    packed = _pack(items, parts, "r1", capacity, "pack-1")
    done: list[DataFrame] = []
    n = 1
    while True:
        n += 1
        _, open_bins, gaps = _sums(packed)
        gap = F.col("bins") > F.col("bound")
        if gaps == 1:  # a partner for it
            other = packed.where(~gap).agg(F.min("part"), F.min_by("bins", "part")).first()
            if other[0] is not None:
                gap, open_bins, gaps = gap | (F.col("part") == other[0]), open_bins + other[1], 2
        if gaps < 2:
            break
        new = _pack(packed.where(gap).where("last").select("doc_id", "total").withColumnRenamed("total", "tokens"), gaps, f"r{n}", capacity, f"pack-{n}")
        if _sums(new)[0] >= open_bins:
            break
        done.append(packed.where(~gap))
        packed = new
    for d in done:
        packed = packed.unionByName(d)
    return packed.select("doc_id", "piece", "tokens", "bin_id", "bin_offset", (F.col("bins") == F.col("bound")).alias("certified"))
