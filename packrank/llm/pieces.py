"""SentencePiece encoding and decoding with sampling without replacement.

A text splits into segments that no piece crosses, so its lattice is a chain of small ones; equal segments of a batch share theirs. Backward sums of weights turn every
place of a lattice into a choice among pieces. Distinct segmentations come out by descending perturbed score: the whole lattice gets a Gumbel value, the best path keeps
it, and at each place of that path the pieces not taken form a bundle with a truncated Gumbel as its bound. The best bundle is opened next, and so on (A* on
perturbed bounds). All randomness is a hash of the row's key.
"""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .anchors import _tables
from .common import text_of

MODEL = "/opt/tokenizers/piece_bpe_32k.model"
#: Ids from here on stand for a character spelt in byte pieces, until they are written out.
SPELT = 1 << 20
M64 = (1 << 64) - 1


def _mix(x: np.ndarray) -> np.ndarray:
    with np.errstate(over="ignore"):
        x = x ^ (x >> np.uint64(30))
        x = x * np.uint64(0xBF58476D1CE4E5B9)
        x = x ^ (x >> np.uint64(27))
        x = x * np.uint64(0x94D049BB133111EB)
        return x ^ (x >> np.uint64(31))


def uniform(keys: np.ndarray, *parts) -> np.ndarray:
    """Numbers within (0, 1) from integer keys."""
    x = keys.astype(np.uint64)
    with np.errstate(over="ignore"):
        for p in parts:
            x = _mix(x + np.asarray(p).astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.uint64(0x632BE59BD9B4E019))
    return ((x >> np.uint64(11)).astype(np.float64) + 0.5) / (1 << 53)


class Pieces:
    """Vocabulary of a public model as look-up tables. The rank of a merge gives its weight: minus ``power`` times log of (2 + rank)."""

    def __init__(self, path: str = MODEL, power: float = 1.0):
        import sentencepiece

        sp = sentencepiece.SentencePieceProcessor(model_file=path)
        n = sp.vocab_size()
        self.texts: list[bytes] = [b""] * n
        self.byte_id = np.zeros(256, np.int32)
        by_len: dict[int, list[tuple[int, int]]] = {}
        heads: dict[int, set[str]] = {}
        self.weight = np.zeros(n)
        rest = []
        for i in range(n):
            if sp.is_byte(i):
                b = int(sp.id_to_piece(i)[3:5], 16)
                self.byte_id[b], self.texts[i] = i, bytes([b])
            elif not (sp.is_control(i) or sp.is_unknown(i) or sp.is_unused(i)):
                rest.append(i)
        self.weight[:] = -power * math.log(2 + n) - 1.5
        first = min(rest)
        self.first_text = {}
        for i in rest:
            t = sp.id_to_piece(i).replace("▁", " ")
            self.texts[i] = t.encode()
            self.weight[i] = -power * math.log(2 + i - first)
            by_len.setdefault(len(t), []).append((self._hash(t), i))
            for k in range(1, len(t)):
                heads.setdefault(k, set()).add(t[:k])
            if len(t) == 1:
                self.first_text[t] = i
        self.longest = max(by_len)
        #: Neighbouring characters that some piece holds; a place between any others is crossed by no piece, and lattices are cut there.
        self.pairs = np.zeros(1 << 20, bool)
        for rows in by_len.values():
            for _, i in rows:
                cp = np.frombuffer(self.texts[i].decode().encode("utf-32-le"), np.uint32)
                self.pairs[self.pair_slot(cp[:-1], cp[1:])] = True
        self.tables = {}
        #: Sieves of 256 KB for each length stay in a core's cache; a false hit costs a look-up, never a wrong piece.
        self.sieve_bits = 18
        for n_chars, rows in by_len.items():
            rows.sort()
            hs = np.array([h for h, _ in rows], np.uint64)
            sieve = np.zeros(1 << self.sieve_bits, bool)
            sieve[hs >> np.uint64(64 - self.sieve_bits)] = True
            self.tables[n_chars] = (hs, np.array([i for _, i in rows], np.int64), sieve)
        #: By length: may a longer piece begin like this?
        self.prefixes = {}
        for k in range(1, self.longest + 1):
            self.prefixes[k] = np.zeros(1 << self.sieve_bits, bool)
            for t in heads.get(k, ()):
                self.prefixes[k][self._hash(t) >> (64 - self.sieve_bits)] = True

    @staticmethod
    def _finish(h: np.ndarray) -> np.ndarray:
        return _mix(h)

    @staticmethod
    def pair_slot(a: np.ndarray, b: np.ndarray) -> np.ndarray:
        with np.errstate(over="ignore"):
            return (a.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + b.astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93)) >> np.uint64(44)

    def _hash(self, t: str) -> int:
        up, _ = _tables(64)
        cp = np.frombuffer(t.encode("utf-32-le"), np.uint32).astype(np.uint64)
        with np.errstate(over="ignore"):
            return int(self._finish(np.array([((cp + np.uint64(1)) * up[: len(cp)]).sum(dtype=np.uint64)], np.uint64))[0])

    def decode(self, ids) -> str:
        """Text of a list of ids; the space put in front by encoding goes."""
        out = b"".join([self.texts[i] for i in ids])
        return (out[1:] if out[:1] == b" " else out).decode("utf-8", "replace")


class Lattices:
    """Lattices of distinct chunks. Arcs of all places lie in flat arrays, those of one place together from ``ptr`` on, shorter ones first."""

    def __init__(self, pieces: Pieces, cp: np.ndarray, lens: np.ndarray):
        n = len(cp)
        self.ends = np.cumsum(lens)
        self.starts = self.ends - lens
        left = np.repeat(self.ends, lens) - np.arange(n)
        up, down = _tables(n + 1)
        with np.errstate(over="ignore"):
            sums = np.zeros(n + 1, np.uint64)
            np.cumsum((cp.astype(np.uint64) + np.uint64(1)) * up[:n], out=sums[1:])
        found = []
        at, shift = np.arange(n), np.uint64(64 - pieces.sieve_bits)
        for k in range(1, min(pieces.longest, int(lens.max(initial=1))) + 1):
            # Only places where some piece may start with the first k characters go on.
            at = at[left[at] >= k]
            with np.errstate(over="ignore"):
                h = Pieces._finish((sums[at + k] - sums[at]) * down[at])
            slot = h >> shift
            if k in pieces.tables:
                hs, of, sieve = pieces.tables[k]
                hit = np.flatnonzero(sieve[slot])
                j = np.minimum(np.searchsorted(hs, h[hit]), len(hs) - 1)
                ok = hs[j] == h[hit]
                found.append((at[hit[ok]], k, of[j[ok]]))
            at = at[pieces.prefixes[k][slot]]
        alone = np.ones(n, bool)
        for x, k, _ in found:
            if k == 1:
                alone[x] = False
        lone = np.flatnonzero(alone)
        c = cp[lone].astype(np.int64)
        found.insert(0, (lone, 1, SPELT + c))
        self.left = left
        self.count = np.zeros(n, np.int64)
        for x, _, _ in found:
            self.count[x] += 1
        # Places by distance from their chunk's end (a radix sort where it can); arcs in the order of their places.
        far_most = int(left.max(initial=0))
        places = np.argsort(left.astype(np.uint16) if far_most < 1 << 16 else left, kind="stable")
        sizes = self.count[places]
        first = np.cumsum(sizes) - sizes
        self.ptr = np.empty(n, np.int64)
        self.ptr[places] = first
        m = int(sizes.sum())
        self.src, self.chars, self.ids, w = np.empty(m, np.int64), np.empty(m, np.int64), np.empty(m, np.int32), np.empty(m)
        free = self.ptr.copy()
        for x, k, i in found:
            slot = free[x]
            free[x] += 1
            self.src[slot], self.chars[slot], self.ids[slot] = x, k, i
            w[slot] = pieces.weight[i] if i is not found[0][2] else _spelt_bytes(c) * pieces.weight[0]
        stop = self.src + self.chars
        stop[self.left[self.src] == self.chars] = n
        # Backward sums, all places at one distance from their chunk's end at once.
        beta = np.zeros(n + 1)
        self.p = np.zeros(len(w))
        far = np.r_[0, np.cumsum(np.bincount(left, minlength=1)[1:])].tolist()
        bounds = np.r_[first, m]
        for lo, hi in zip(far[:-1], far[1:], strict=True):
            if lo == hi:
                continue
            x, y = int(bounds[lo]), int(bounds[hi])
            inner, n_arcs = first[lo:hi] - x, sizes[lo:hi]
            v = w[x:y] + beta[stop[x:y]]
            top = np.maximum.reduceat(v, inner)
            v = np.exp(v - np.repeat(top, n_arcs))
            total = np.add.reduceat(v, inner)
            beta[places[lo:hi]] = top + np.log(total)
            self.p[x:y] = v / np.repeat(total, n_arcs)
        #: Mass of all other arcs of the place, summed without them so that it keeps its digits where it is tiny.
        self.other = 1 - self.p
        small = np.flatnonzero(self.other < 1e-6)
        own = self.src[small]
        n_arcs = self.count[own]
        if len(small):
            inner = np.cumsum(n_arcs) - n_arcs
            every = np.arange(int(n_arcs.sum())) - np.repeat(inner - self.ptr[own], n_arcs)
            self.other[small] = np.add.reduceat(np.where(every == np.repeat(small, n_arcs), 0.0, self.p[every]), inner)
        run = np.cumsum(self.p)
        self.cum = run - np.repeat(run[first] - self.p[first], sizes) if n else run

    def sample(self, state: np.ndarray, keys: np.ndarray, salt) -> tuple[np.ndarray, ...]:
        """A path from each state to its chunk's end: (which, round, arc) of its steps, unordered."""
        which = np.arange(len(state))
        cur = state.copy()
        out = []
        r = 0
        while len(which):
            u = uniform(keys[which], salt[which], np.full(len(which), r))
            arc = self.ptr[cur]
            last = arc + self.count[cur] - 1
            go = np.flatnonzero((self.cum[arc] < u) & (arc < last))
            while len(go):
                arc[go] += 1
                a = arc[go]
                go = go[(self.cum[a] < u[go]) & (a < last[go])]
            out.append((which, np.full(len(which), r), arc))
            step = self.chars[arc]
            more = self.left[cur] > step
            cur = (cur + step)[more]
            which = which[more]
            r += 1
        if not out:
            z = np.zeros(0, np.int64)
            return z, z, z
        return tuple(np.concatenate(x) for x in zip(*out, strict=True))


def _spelt_bytes(c: np.ndarray) -> np.ndarray:
    return 1 + (c > 0x7F) + (c > 0x7FF) + (c > 0xFFFF)


def _spell(ids: np.ndarray, byte_id: np.ndarray) -> np.ndarray:
    """``ids`` with every spelt character as its byte pieces."""
    at = np.flatnonzero(ids >= SPELT)
    if not len(at):
        return ids
    c = ids[at] - SPELT
    n = np.ones(len(ids), np.int64)
    n[at] = _spelt_bytes(c)
    out = np.repeat(ids, n)
    begin = (np.cumsum(n) - n)[at]
    own = n[at]
    inside = np.arange(int(own.sum())) - np.repeat(np.cumsum(own) - own, own)
    out[np.repeat(begin, own) + inside] = byte_id[np.frombuffer(c.astype("<u4").tobytes().decode("utf-32-le").encode(), np.uint8)]
    return out


def _truncated(mu: np.ndarray, bound, u: np.ndarray) -> np.ndarray:
    """Gumbel values with location ``mu``, given that none exceeds ``bound``."""
    e = np.exp(np.clip(mu - bound, -745, 700))
    return mu - np.log(e - np.log(u))


def _segments(pieces: Pieces, texts: list[str]) -> tuple[np.ndarray, np.ndarray, Lattices]:
    """(lattice of each segment, segments of each text, lattices). Equal segments share a lattice, found by a 64-bit hash and the length."""
    joined = "".join([" " + t for t in texts if t])
    cp = np.frombuffer(joined.encode("utf-32-le"), np.uint32)
    n = len(cp)
    if not n:
        return np.zeros(0, np.int64), np.zeros(len(texts), np.int64), Lattices(pieces, cp, np.zeros(0, np.int64))
    lens = np.array([len(t) + 1 if t else 0 for t in texts], np.int64)
    cut = np.ones(n, bool)
    cut[1:] = ~pieces.pairs[Pieces.pair_slot(cp[:-1], cp[1:])]
    begin = np.cumsum(lens) - lens
    cut[begin[lens > 0]] = True
    at = np.flatnonzero(cut)
    size = np.diff(np.r_[at, n])
    up, down = _tables(n + 1)
    with np.errstate(over="ignore"):
        sums = np.zeros(n + 1, np.uint64)
        np.cumsum((cp.astype(np.uint64) + np.uint64(1)) * up[:n], out=sums[1:])
        h = _mix((sums[at + size] - sums[at]) * down[at]) + size.astype(np.uint64)
    _, one, which = np.unique(h, return_index=True, return_inverse=True)
    starts, sizes = at[one], size[one]
    offs = np.cumsum(sizes) - sizes
    take = np.repeat(starts - offs, sizes) + np.arange(int(sizes.sum()))
    counts = np.searchsorted(at, begin + lens) - np.searchsorted(at, begin)
    return which, counts, Lattices(pieces, cp[take], sizes)


class _Path:
    """One segmentation: arcs of its steps, mass before each step, and bounds of the bundles beside it."""

    __slots__ = ("arc", "occ", "before", "bound", "shut", "total", "score")


def batch_samples(pieces: Pieces, texts: list[str], keys: list[int], k: int) -> list[list[tuple[np.ndarray, float, float, float]]]:
    """For each text up to ``k`` distinct segmentations: (ids, log probability, perturbed score, inclusion probability)."""
    occ, size, lat = _segments(pieces, texts)
    first = np.r_[0, np.cumsum(size)]
    key = _mix(np.array([x & M64 for x in keys], np.uint64) + np.uint64(0x9E3779B97F4A7C15))
    number = np.arange(len(occ)) - np.repeat(first[:-1], size)
    okey = np.repeat(key, size)
    per_doc: list[list[_Path]] = [[] for _ in texts]

    def walk(docs: np.ndarray, state: np.ndarray, which: np.ndarray, sample: int):
        """Steps for segments ``which`` from ``state``, ordered by segment and round, with the cuts between documents."""
        o, r, a = lat.sample(state, okey[which], number[which] + sample * 1_000_003)
        n = np.bincount(o, minlength=len(which))
        steps = np.empty_like(a)
        steps[(np.cumsum(n) - n)[o] + r] = a
        o, a = np.repeat(which, n), steps
        return o, a, np.r_[np.searchsorted(o, first[docs]), len(o)]

    def close(docs: np.ndarray, a: np.ndarray, o: np.ndarray, cuts: np.ndarray, open_from: np.ndarray, limit: np.ndarray, sample: int) -> None:
        """Paths of all ``docs`` from their steps, with bounds of the bundles beside steps from ``open_from`` on."""
        n = np.diff(cuts)
        p = lat.p[a]
        run = np.cumsum(np.log(p))
        base = np.repeat(np.r_[0.0, run[cuts[1:-1] - 1]], n)
        after = run - base
        before = after - np.log(p)
        step = np.arange(len(a)) - np.repeat(cuts[:-1], n)
        rest = lat.other[a]
        live = (rest > 0) & (step >= np.repeat(open_from, n))
        bound = np.full(len(a), -np.inf)
        u = uniform(np.repeat(key[docs], n)[live], np.full(int(live.sum()), 77_000 + sample), step[live])
        bound[live] = _truncated(before[live] + np.log(rest[live]), np.repeat(limit, n)[live], u)
        for d, x, y, g in zip(docs.tolist(), cuts[:-1].tolist(), cuts[1:].tolist(), limit.tolist(), strict=True):
            q = _Path()
            q.arc, q.occ, q.before, q.bound, q.shut, q.total, q.score = a[x:y], o[x:y], before[x:y], bound[x:y], {}, float(after[y - 1]), g
            per_doc[d].append(q)

    everyone = np.flatnonzero(size > 0)
    if len(everyone):
        o, a, cuts = walk(everyone, lat.starts[occ], np.arange(len(occ)), 0)
        top = -np.log(-np.log(uniform(key[everyone], np.full(len(everyone), 55_555))))
        close(everyone, a, o, cuts, np.zeros(len(everyone), np.int64), top, 0)
    floor = np.full(len(texts), -np.inf)
    for sample in range(1, k + 1):
        docs, states, which, heads, limits = [], [], [], [], []
        for d in everyone.tolist():
            paths = per_doc[d]
            if len(paths) < sample:
                continue
            best = max(paths, key=lambda q: q.bound.max())
            t = int(best.bound.argmax())
            g = float(best.bound[t])
            if g == -np.inf:
                continue
            if sample == k:
                floor[d] = g
                continue
            st = int(lat.src[best.arc[t]])
            base = int(lat.ptr[st])
            shut = best.shut.setdefault(t, [int(best.arc[t]) - base])
            pr = lat.p[base : base + int(lat.count[st])].copy()
            pr[shut] = 0
            c = np.cumsum(pr)
            u = float(uniform(key[d : d + 1], [33_000 + sample])[0])
            arc = int(min(np.searchsorted(c, u * c[-1], side="right"), np.flatnonzero(pr)[-1]))
            shut.append(arc)
            pr[arc] = 0
            rest = float(pr.sum())
            best.bound[t] = _truncated(np.array([best.before[t] + math.log(rest)]), g, uniform(key[d : d + 1], [44_000 + sample]))[0] if rest > 0 else -np.inf
            here = int(best.occ[t])
            docs.append(d), limits.append(g)
            heads.append((np.append(best.arc[:t], base + arc), best.occ[: t + 1]))
            step = int(lat.chars[base + arc])
            if lat.left[st] > step:
                states.append(np.array([st + step])), which.append(np.array([here]))
            follow = np.arange(here + 1, first[d + 1])
            states.append(lat.starts[occ[follow]]), which.append(follow)
        if not docs:
            continue
        ds = np.array(docs)
        o, a, cuts = walk(ds, np.concatenate(states), np.concatenate(which), sample)
        parts = [[], []]
        for (ha, ho), x, y in zip(heads, cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
            for part, h, f in zip(parts, (ha, ho), (a, o), strict=True):
                part += [h, f[x:y]]
        grown = np.array([len(h[0]) for h in heads])
        a2, o2 = (np.concatenate(x) for x in parts)
        close(ds, a2, o2, np.r_[0, np.cumsum(grown + np.diff(cuts))], grown, np.array(limits), sample)
    out = []
    for d, t in enumerate(texts):
        rows = []
        for q in per_doc[d]:
            ids = _spell(lat.ids[q.arc], pieces.byte_id)
            kappa = float(floor[d])
            inc = 1.0 if kappa == -np.inf else float(-np.expm1(-np.exp(min(50.0, q.total - kappa))))
            rows.append((ids, q.total, q.score, inc))
        if not t:
            rows = [(np.zeros(0, np.int32), 0.0, float(-np.log(-np.log(uniform(key[d : d + 1], [55_555])[0]))), 1.0)]
        out.append(rows)
    return out


_loaded: dict[str, Pieces] = {}


def pieces_of(path: str = MODEL) -> Pieces:
    if path not in _loaded:
        _loaded[path] = Pieces(path)
    return _loaded[path]


#: Characters of text handled at once in a worker.
AT_ONCE = 240_000


def _groups(texts: list[str]) -> Iterator[tuple[int, int]]:
    lo, n = 0, 0
    for i, t in enumerate(texts):
        n += len(t)
        if n >= AT_ONCE:
            yield lo, i + 1
            lo, n = i + 1, 0
    if lo < len(texts):
        yield lo, len(texts)


def _key(doc_id, text: str) -> int:
    if doc_id is not None:
        return int(doc_id)
    return int.from_bytes(hashlib.md5(text.encode()).digest()[:8], "big")


SAMPLED = "doc_id long, sample int, n_tokens long, ids_sha256 string, log_prob double, score double, inclusion double, round_trip boolean"


def encode_samples(docs: DataFrame, k: int = 2, path: str = MODEL, with_ids: bool = True) -> DataFrame:
    """A row for each document and each of up to ``k`` distinct segmentations of its whole text, best perturbed score first.

    ``ids`` are the pieces; ``round_trip`` tells that decoding gives the text back. A null text counts as empty, which has one segmentation, without pieces. Equal rows
    get equal samples; a row without id is seeded by its text.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pieces = pieces_of(path)
        for b in batches:
            ids, texts = b.column(0).to_pylist(), b.column(1).to_pylist()
            for lo, hi in _groups(texts):
                cols: list[list] = [[] for _ in range(8)]
                flat, cuts = [], [0]
                part = texts[lo:hi]
                for d, t, rows in zip(ids[lo:hi], part, batch_samples(pieces, part, [_key(d, t) for d, t in zip(ids[lo:hi], part, strict=True)], k), strict=True):
                    for n, (x, lp, g, inc) in enumerate(rows):
                        back = pieces.decode(x.tolist()) == t
                        for c, v in zip(cols, (d, n + 1, len(x), hashlib.sha256(x.astype("<i4").tobytes()).hexdigest(), round(lp, 6), round(g, 6), round(inc, 9), back), strict=True):
                            c.append(v)
                        if with_ids:
                            flat.append(x)
                            cuts.append(cuts[-1] + len(x))
                kinds = [pa.int64(), pa.int32(), pa.int64(), pa.string(), pa.float64(), pa.float64(), pa.float64(), pa.bool_()]
                arrays = [pa.array(c, t) for c, t in zip(cols, kinds, strict=True)]
                names = [x.split()[0] for x in SAMPLED.split(", ")]
                if with_ids:
                    values = pa.array(np.concatenate(flat).astype(np.int32) if flat else np.zeros(0, np.int32))
                    arrays.append(pa.ListArray.from_arrays(pa.array(cuts, pa.int32()), values))
                    names.append("ids")
                yield pa.RecordBatch.from_arrays(arrays, names)

    return docs.select("doc_id", text_of().alias("text")).mapInArrow(run, SAMPLED + (", ids array<int>" if with_ids else ""))


def decode_ids(encoded: DataFrame, path: str = MODEL) -> DataFrame:
    """``encoded`` (doc_id, sample, ids) with ``text``. Null ids give null."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pieces = pieces_of(path)
        for b in batches:
            text = pa.array([None if x is None else pieces.decode(x) for x in b.column(2).to_pylist()], pa.string())
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), text], ["doc_id", "sample", "text"])

    return encoded.select("doc_id", "sample", "ids").mapInArrow(run, "doc_id long, sample int, text string")
