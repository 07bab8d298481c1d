"""Suffix arrays by linear grouping, and repeated windows from them.

Suffixes are grouped by their Lyndon prefixes. Groups are taken from the highest down; each suffix of the group points at the nearest earlier suffix of a lower group,
and those pointed at move up into a new group right above the rest of theirs, the more pointers the higher. A second sweep from the lowest suffix up emits the
order inside each group along the same pointers. Symbols are never renamed.
"""

from __future__ import annotations

from collections import defaultdict
from itertools import groupby

import numpy as np


def suffix_array(text: np.ndarray) -> np.ndarray:
    """Order of all suffixes of ``text``, integers above 0. A smaller end mark is added and left out of the result."""
    n = len(text) + 1
    if n == 1:
        return np.zeros(0, np.int64)
    full = np.append(np.asarray(text, np.int64), 0)
    if len(text) and full[:-1].min() <= 0:
        raise ValueError("symbols must be positive")
    order = np.argsort(full, kind="stable")
    runs = np.r_[True, full[order][1:] != full[order][:-1]]
    starts = np.flatnonzero(runs)
    group = np.empty(n, np.int64)
    group[order] = starts[np.cumsum(runs) - 1]
    slots, where, of = order.tolist(), [0] * n, group.tolist()
    at = np.empty(n, np.int64)
    at[order] = np.arange(n)
    where = at.tolist()
    size = [0] * n
    for s, c in zip(starts.tolist(), np.diff(np.r_[starts, n]).tolist(), strict=True):
        size[s] = c
    lower = [-1] * n
    hi = n
    while hi > 0:
        first = of[slots[hi - 1]]
        if hi - first == 1:
            s = slots[first]
            p = s - 1
            while p >= 0 and of[p] >= first:
                p = lower[p]
            lower[s] = p
            if p >= 0 and size[of[p]] > 1:
                # one pointer: the suffix leaves its group for a new one just above
                g = of[p]
                k = size[g] = size[g] - 1
                e = g + k
                q = slots[e]
                x = where[p]
                slots[x], slots[e] = q, p
                where[q], where[p] = x, e
                of[p] = e
                size[e] = 1
            hi = first
            continue
        members = sorted(slots[first:hi])
        points: dict[int, int] = defaultdict(int)
        for s in members:
            p = s - 1
            while p >= 0 and of[p] >= first:
                p = lower[p]
            lower[s] = p
            if p >= 0:
                points[p] += 1
        if points:
            moving = sorted(points, key=lambda p: (-points[p], of[p]))
            for (_, g), ps in groupby(moving, key=lambda p: (-points[p], of[p])):
                ps = list(ps)
                if len(ps) == size[g]:
                    continue
                size[g] -= len(ps)
                start = g + size[g]
                size[start] = len(ps)
                e = start + len(ps) - 1
                for p in ps:
                    q, x = slots[e], where[p]
                    slots[x], slots[e] = q, p
                    where[q], where[p] = x, e
                    e -= 1
                for p in ps:
                    of[p] = start
        hi = first
    # Second sweep.
    out = [-1] * n
    free = list(range(n))
    done = bytearray(n)
    out[0] = n - 1
    done[n - 1] = 1
    for i in range(n):
        p = out[i] - 1
        while p >= 0 and not done[p]:
            g = of[p]
            out[free[g]] = p
            free[g] += 1
            done[p] = 1
            p = lower[p]
    return np.array(out[1:], np.int64)


def repeated_windows(contexts: list[bytes], anchors: list[int], starts: list[int], span: int = 400, block: int = 50) -> list[np.ndarray]:
    """For each context, which windows of ``span`` bytes starting at 0 .. starts[i] - 1 occur at another such start.

    Contexts are cut into blocks on a grid through their anchor, so windows that agree have grids that agree. The suffix array is over
    blocks: suffixes that share the blocks inside a window form a class. What a window holds besides (bytes before the first and after the last block,
    ``block`` in all) is compared within the class by 64-bit hashes of both parts.
    """
    inner = span // block - 1
    if span % block or inner < 1:
        raise ValueError("span must be a multiple of block, at least twice it")
    names: dict[bytes, int] = {}
    seq, owner, place = [], [], []
    for i, (c, a) in enumerate(zip(contexts, anchors, strict=True)):
        s = a % block
        for t in range(s, len(c) - block + 1, block):
            b = c[t : t + block]
            seq.append(names.setdefault(b, len(names) + 2))
            owner.append(i), place.append(t)
        seq.append(1), owner.append(-1), place.append(0)
    hit = [np.zeros(w, bool) for w in starts]
    text = np.array(seq, np.int64)
    if len(text) <= inner:
        return hit
    sa = suffix_array(text)
    own, at = np.array(owner), np.array(place)
    sa = sa[sa <= len(text) - inner]
    whole = np.ones(len(sa), bool)
    same = np.ones(len(sa), bool)
    same[:1] = False
    for k in range(inner):
        x = text[sa + k]
        whole &= x > 1
        same[1:] &= x[1:] == x[:-1]
    keep = whole
    cls = np.cumsum(~same)[keep]
    sa = sa[keep]
    counts = np.bincount(cls) if len(cls) else np.zeros(0, np.int64)
    many = counts[cls] > 1 if len(cls) else np.zeros(0, bool)
    sa, cls = sa[many], cls[many]
    if not len(sa):
        return hit
    lens = np.array([len(c) for c in contexts], np.int64)
    offs = np.r_[0, np.cumsum(lens)]
    data = np.frombuffer(b"".join(contexts) + bytes(span), np.uint8)
    o, t = own[sa], at[sa]
    base, size, room = offs[o] + t, lens[o], np.array(starts, np.int64)[o]
    mul = np.uint64(0x9E3779B97F4A7C15 | 1)
    with np.errstate(over="ignore"):
        right = [np.zeros(len(sa), np.uint64)]
        for k in range(block):
            b = data[np.minimum(base + inner * block + k, len(data) - 1)].astype(np.uint64)
            right.append(right[-1] * mul + b + np.uint64(1))
        left = np.zeros(len(sa), np.uint64)
        for x in range(block):
            if x:
                left = left * mul + data[np.maximum(base - x, 0)].astype(np.uint64) + np.uint64(1)
            start = t - x
            ok = np.flatnonzero((start >= 0) & (start < room) & (start + span <= size))
            if len(ok) < 2:
                continue
            key = left[ok] * np.uint64(0xD6E8FEB86659FD93)
            key ^= key >> np.uint64(31)
            key = (key + right[block - x][ok]) * np.uint64(0xA0761D6478BD642F)
            key ^= key >> np.uint64(29)
            key = (key + cls[ok].astype(np.uint64)) * np.uint64(0xE7037ED1A0B428DB)
            order = np.argsort(key, kind="stable")
            k2 = key[order]
            twin = np.zeros(len(k2), bool)
            eq = k2[1:] == k2[:-1]
            twin[1:] |= eq
            twin[:-1] |= eq
            for j in ok[order[twin]].tolist():
                hit[o[j]][t[j] - x] = True
    return hit
