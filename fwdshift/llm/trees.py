"""Histogram trees in numpy: gradient boosting and random forests, flattened into node arrays."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

BINS = 48


@dataclass(frozen=True)
class Trees:
    """All trees' nodes in arrays of (tree, node); a leaf points at itself, so scoring is `depth` gathers."""

    feature: np.ndarray
    threshold: np.ndarray
    left: np.ndarray
    right: np.ndarray
    value: np.ndarray
    depth: int
    base: float

    def raw(self, x: np.ndarray) -> np.ndarray:
        """Sum of leaf values (plus base) for each row of x."""
        n = len(x)
        out = np.full(n, self.base)
        rows = np.arange(n)
        for t in range(len(self.feature)):
            at = np.zeros(n, dtype=np.int32)
            for _ in range(self.depth):
                go = x[rows, self.feature[t][at]] <= self.threshold[t][at]
                at = np.where(go, self.left[t][at], self.right[t][at])
            out += self.value[t][at]
        return out


def edges(x: np.ndarray) -> list[np.ndarray]:
    """Candidate thresholds of each feature: quantiles, midway between neighbouring values."""
    out = []
    for j in range(x.shape[1]):
        v = np.unique(x[:, j])
        if len(v) > BINS:
            v = np.unique(np.quantile(x[:, j], np.linspace(0, 1, BINS)))
        out.append((v[1:] + v[:-1]) / 2)
    return out


def _grow(binned, cuts, g, h, depth, lam, least, monotone, rng, share):
    """One tree, level by level; g, h are gradients and hessians. Returns node arrays."""
    n, m = binned.shape
    size = 2 ** (depth + 1) - 1
    feature, threshold = np.zeros(size, np.int32), np.full(size, np.inf)
    left, right, value = np.arange(size, dtype=np.int32), np.arange(size, dtype=np.int32), np.zeros(size)
    low, high = np.full(size, -np.inf), np.full(size, np.inf)
    node = np.zeros(n, np.int64)
    width = max(len(c) for c in cuts) + 1
    sg, sh = np.bincount(node, g, size), np.bincount(node, h, size)
    value[0] = np.clip(-sg[0] / (sh[0] + lam), low[0], high[0])
    for level in range(depth):
        start, count = 2**level - 1, 2**level
        live = (node >= start) & (node < start + count)
        if not live.any():
            break
        local, gl, hl, bl = node[live] - start, g[live], h[live], binned[live]
        best_gain, best_f, best_b = np.zeros(count), np.full(count, -1), np.zeros(count, int)
        tg, th = np.bincount(local, gl, count), np.bincount(local, hl, count)
        allowed = np.ones((count, m), bool) if share >= 1 else rng.random((count, m)) < share
        for f in range(m):
            if not len(cuts[f]):
                continue
            key = local * width + bl[:, f]
            lg = np.bincount(key, gl, count * width).reshape(count, width).cumsum(1)[:, : len(cuts[f])]
            lh = np.bincount(key, hl, count * width).reshape(count, width).cumsum(1)[:, : len(cuts[f])]
            rg, rh = tg[:, None] - lg, th[:, None] - lh
            wl, wr = -lg / (lh + lam), -rg / (rh + lam)
            gain = lg**2 / (lh + lam) + rg**2 / (rh + lam) - (tg**2 / (th + lam))[:, None]
            bad = (lh < least) | (rh < least)
            if monotone is not None and monotone[f]:
                bad |= monotone[f] * (wr - wl) < 0
            gain = np.where(bad | ~allowed[:, [f]], 0, gain)
            b = gain.argmax(1)
            top = gain[np.arange(count), b]
            better = top > best_gain + 1e-9
            best_gain, best_f, best_b = np.where(better, top, best_gain), np.where(better, f, best_f), np.where(better, b, best_b)
        for k in np.flatnonzero(best_f >= 0):
            p, f, b = start + k, best_f[k], best_b[k]
            l, r = 2 * p + 1, 2 * p + 2
            feature[p], threshold[p], left[p], right[p] = f, cuts[f][b], l, r
            mine = node == p
            goes = binned[:, f] <= b
            a, z = mine & goes, mine & ~goes
            node[a], node[z] = l, r
            wl = np.clip(-g[a].sum() / (h[a].sum() + lam), low[p], high[p])
            wr = np.clip(-g[z].sum() / (h[z].sum() + lam), low[p], high[p])
            value[l], value[r] = wl, wr
            low[l], high[l], low[r], high[r] = low[p], high[p], low[p], high[p]
            if monotone is not None and monotone[f]:
                mid = (wl + wr) / 2
                if monotone[f] > 0:
                    high[l], low[r] = mid, mid
                else:
                    low[l], high[r] = mid, mid
    return feature, threshold, left, right, value, node


def boost(x, y, trees=60, depth=4, rate=0.2, lam=1.0, least=1.0, monotone=None, seed=7) -> Trees:
    """Logistic gradient boosting; monotone holds -1, 0 or +1 for each feature."""
    x, y = np.asarray(x, float), np.asarray(y, float)
    cuts = edges(x)
    binned = np.stack([np.searchsorted(c, x[:, j], side="left") for j, c in enumerate(cuts)], 1)
    p = np.clip(y.mean(), 1e-3, 1 - 1e-3)
    base = float(np.log(p / (1 - p)))
    raw, rng, grown = np.full(len(y), base), np.random.default_rng(seed), []
    for _ in range(trees):
        q = 1 / (1 + np.exp(-raw))
        *tree, node = _grow(binned, cuts, q - y, np.maximum(q * (1 - q), 1e-6), depth, lam, least, monotone, rng, 1.0)
        tree[4] = tree[4] * rate
        raw += tree[4][node]
        grown.append(tree)
    return Trees(*[np.stack([t[i] for t in grown]) for i in range(5)], depth, base)


def forest(x, y, trees=40, depth=8, least=2.0, share=0.5, seed=7) -> Trees:
    """Random forest: bootstrap rows, a random share of features at each node, leaves hold the positive share."""
    x, y = np.asarray(x, float), np.asarray(y, float)
    cuts = edges(x)
    binned = np.stack([np.searchsorted(c, x[:, j], side="left") for j, c in enumerate(cuts)], 1)
    rng, grown = np.random.default_rng(seed), []
    for _ in range(trees):
        weight = np.bincount(rng.integers(0, len(y), len(y)), minlength=len(y)).astype(float)
        # variance reduction on 0/1 labels is the Gini criterion: gradient -y, hessian 1
        *tree, _ = _grow(binned, cuts, -y * weight, weight, depth, 1e-9, least, None, rng, share)
        tree[4] = tree[4] / trees
        grown.append(tree)
    return Trees(*[np.stack([t[i] for t in grown]) for i in range(5)], depth, 0.0)
