"""Content-defined anchors: every window of ``span`` bytes names one position inside it by content alone.

Two equal windows name the same place in themselves, so repeated windows meet under one key wherever they lie.
"""

from __future__ import annotations

import numpy as np

#: Bytes of the string that is hashed at a position.
GRAM = 24
_BASE = 0x9E3779B97F4A7C15 | 1
_INVERSE = pow(_BASE, -1, 1 << 64)


def _powers(base: int, n: int) -> np.ndarray:
    out = np.empty(n, np.uint64)
    out[0] = 1
    k = 1
    b = np.uint64(base)
    step = b
    with np.errstate(over="ignore"):
        while k < n:
            m = min(k, n - k)
            out[k : k + m] = out[:m] * step
            step = step * step
            k += m
    return out


_cache: dict[str, np.ndarray] = {}


def _tables(n: int) -> tuple[np.ndarray, np.ndarray]:
    if "up" not in _cache or len(_cache["up"]) < n:
        size = 1 << max(16, (n - 1).bit_length())
        _cache["up"], _cache["down"] = _powers(_BASE, size), _powers(_INVERSE, size)
    return _cache["up"], _cache["down"]


def gram_hashes(data: np.ndarray, gram: int = GRAM) -> np.ndarray:
    """A mixed 64-bit hash of each run of ``gram`` bytes, from prefix sums of a polynomial modulo 2 ** 64."""
    n = len(data)
    up, down = _tables(n + 1)
    with np.errstate(over="ignore"):
        sums = np.empty(n + 1, np.uint64)
        sums[0] = 0
        np.cumsum((data.astype(np.uint64) + np.uint64(1)) * up[:n], out=sums[1:])
        h = (sums[gram:] - sums[:-gram]) * down[: n - gram + 1]
        h ^= h >> np.uint64(32)
        h *= np.uint64(0xD6E8FEB86659FD93)
        h ^= h >> np.uint64(29)
        h *= np.uint64(0xD6E8FEB86659FD93)
        h ^= h >> np.uint64(32)
    return h


def window_minima(h: np.ndarray, w: int) -> np.ndarray:
    """Minimum of each ``w`` neighbours: block-wise running minima from both sides."""
    n = len(h)
    pad = -n % w
    x = np.concatenate([h, np.full(pad, np.iinfo(np.uint64).max, np.uint64)]).reshape(-1, w)
    left = np.minimum.accumulate(x, axis=1).ravel()
    right = np.minimum.accumulate(x[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(right[: n - w + 1], left[w - 1 : n])


def anchors(data: np.ndarray, span: int = 400, gram: int = GRAM) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(hash, position, first window, last window) of each anchor, by position; windows are numbered by their first byte.

    A window's anchor is its least hash, the first one among equals. Texts shorter than ``span`` have none.
    """
    if len(data) < span:
        z = np.zeros(0, np.int64)
        return np.zeros(0, np.uint64), z, z, z
    h = gram_hashes(data, gram)
    w = span - gram + 1
    low = window_minima(h, w)
    n = len(low)
    # A run of windows with one minimum has one anchor, unless the same hash comes again within the run.
    at = np.flatnonzero(np.r_[True, low[1:] != low[:-1]])
    end = np.r_[at[1:], n] - 1
    v = low[at]
    # Places that are the minimum of some window: the minimum over windows that hold a place never exceeds its hash.
    top = ~window_minima(~np.concatenate([np.zeros(w - 1, np.uint64), low, np.zeros(w - 1, np.uint64)]), w)
    places = np.flatnonzero(top == h)
    k = np.searchsorted(places, at)
    open_ = np.flatnonzero(h[places[k]] != v)
    while len(open_):
        k[open_] += 1
        open_ = open_[h[places[k[open_]]] != v[open_]]
    p = places[k]
    if (p >= end).all():
        return v, p, at, end
    hs, ps, fs, ls = [], [], [], []
    for i in range(len(at)):
        q, e, j = int(at[i]), int(end[i]), int(k[i])
        while q <= e:
            while h[places[j]] != v[i] or places[j] < q:
                j += 1
            x = int(places[j])
            hs.append(v[i]), ps.append(x), fs.append(q), ls.append(min(e, x))
            q = x + 1
    return np.array(hs, np.uint64), np.array(ps, np.int64), np.array(fs, np.int64), np.array(ls, np.int64)
