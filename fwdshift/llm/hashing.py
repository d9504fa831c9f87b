"""Words of whole batches of texts as 64-bit hashes, by array operations on their UTF-8 bytes; sorted hashes in few bytes."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import zstandard

PIECE = 1 << 18  # bytes hashed at a time
_COEF = np.random.default_rng(77).integers(0, 2**63, 1 << 16, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_M1, _M2 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)
_PACK, _UNPACK = zstandard.ZstdCompressor(level=1), zstandard.ZstdDecompressor()

#: byte classes: 0 parts words, other values are hashed
BLANKS = np.arange(256, dtype=np.uint8)
BLANKS[0] = 255  # no byte of UTF-8
BLANKS[[*range(9, 14), *range(28, 33)]] = 0
LETTERS = np.array([c + 32 if 65 <= c <= 90 else c if c >= 128 or 48 <= c <= 57 or 97 <= c <= 122 else 0 for c in range(256)], np.uint8)


def mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * _M1
    x = (x ^ (x >> np.uint64(27))) * _M2
    return x ^ (x >> np.uint64(31))


def flat_bytes(texts: pa.ChunkedArray | pa.Array | list) -> tuple[np.ndarray, np.ndarray]:
    """All UTF-8 bytes of the texts (null: none), and where each text begins, with the end of the last."""
    if isinstance(texts, list):
        texts = pa.array(texts, pa.large_binary() if any(isinstance(t, bytes) for t in texts) else pa.large_string())
    arr = texts if pa.types.is_large_binary(texts.type) else texts.cast(pa.large_string()).cast(pa.large_binary())
    arr = pc.fill_null(arr, b"")
    arr = pa.concat_arrays(arr.chunks) if isinstance(arr, pa.ChunkedArray) and arr.num_chunks else arr if isinstance(arr, pa.Array) else pa.array([], pa.large_binary())
    offsets = np.frombuffer(arr.buffers()[1], np.int64)[arr.offset : arr.offset + len(arr) + 1] if len(arr) else np.zeros(1, np.int64)
    return np.frombuffer(arr.buffers()[2] or b"", np.uint8)[offsets[0] : offsets[-1]], offsets - offsets[0]


def hashed(data: np.ndarray, offsets: np.ndarray, table: np.ndarray = BLANKS) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all words in order (never 0), and the byte at which each begins."""
    kind = table[data]
    on = kind != 0
    begins = on.copy()
    begins[1:] &= ~on[:-1]
    firsts = offsets[:-1][offsets[:-1] < len(data)]
    begins[firsts] = on[firsts]
    st = np.flatnonzero(begins)
    out, a = np.empty(len(st), np.uint64), 0
    while a < len(st):
        b = max(a + 1, int(np.searchsorted(st, st[a] + PIECE)))
        lo, hi = st[a], st[b] if b < len(st) else len(data)
        s = st[a:b] - lo
        at = np.arange(hi - lo) - np.repeat(s, np.diff(np.append(s, hi - lo)))
        out[a:b] = np.add.reduceat(kind[lo:hi] * _COEF[at & 0xFFFF], s)
        a = b
    out = mix(out)
    out[out == 0] = 1
    return out, st


def words(texts: pa.ChunkedArray | pa.Array | list, table: np.ndarray = BLANKS) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all words in order (never 0), and where the words of each text begin, with the end of the last."""
    data, offsets = flat_bytes(texts)
    out, st = hashed(data, offsets, table)
    return out, np.searchsorted(st, offsets)


def beginnings(some: list[str], table: np.ndarray = BLANKS) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """Hashes of all beginnings of the words, as `words` has them, by running sums: the work follows their length.

    The words are not empty and of ASCII characters that the table keeps. About `PIECE` bytes at a time come as the hashes,
    the length of each beginning, and where those of each word begin.
    """
    ends = np.cumsum([len(w) for w in some])
    a = 0
    while a < len(some):
        b = max(a + 1, int(np.searchsorted(ends, (ends[a - 1] if a else 0) + PIECE, "right")))
        kind = table[np.frombuffer("".join(some[a:b]).encode("ascii"), np.uint8)]
        n = np.diff(ends[a:b], prepend=ends[a - 1] if a else 0)
        s = np.cumsum(n) - n
        at = np.arange(len(kind)) - np.repeat(s, n)
        run = np.cumsum(kind * _COEF[at & 0xFFFF], dtype=np.uint64)
        out = mix(run - np.repeat(np.append(np.uint64(0), run[s[1:] - 1]), n))
        out[out == 0] = 1
        yield out, at + 1, s
        a = b


def planes(x: np.ndarray) -> bytes:
    """Sorted integers as differences, byte by byte, compressed."""
    d = np.diff(x, prepend=np.uint64(0))
    width = max(1, (int(d.max()).bit_length() + 7) // 8) if len(d) else 1
    return bytes([width]) + _PACK.compress(d.view(np.uint8).reshape(-1, 8)[:, :width].T.tobytes())


def unplanes(b: bytes, n: int) -> np.ndarray:
    width = b[0]
    d = np.zeros((n, 8), np.uint8)
    d[:, :width] = np.frombuffer(_UNPACK.decompress(b[1:]), np.uint8).reshape(width, n).T
    return np.cumsum(d.reshape(-1).view(np.uint64))


def packed(x: np.ndarray | bytes) -> bytes:
    return _PACK.compress(x if isinstance(x, bytes) else x.tobytes())


def unpacked(b: bytes, kind) -> np.ndarray:
    return np.frombuffer(_UNPACK.decompress(b), kind)


def cuts(keys: np.ndarray, bits: int, buckets: int) -> np.ndarray:
    """Where the sorted keys of each of so many ranges of hashes begin, with the end."""
    edge = np.array([(i << bits) // buckets for i in range(1, buckets)], np.uint64)
    return np.concatenate([[0], np.searchsorted(keys, edge), [len(keys)]])
