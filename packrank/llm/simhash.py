"""Near duplicates: by SimHash and BK-trees, and by exact Jaccard similarity.

SimHash: fingerprints within radius r agree in at least one of r + 1 blocks of bits, so a shard is a block and its value, and each shard holds its own tree: children
hang by their Hamming distance to the parent, and a search follows only edges within the radius. Shard trees travel by shuffle, not by
broadcast, since together they grow with the data. Jaccard: a prefix-filter join of shingle sets.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import repeat

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import brought_back, discard, durable, set_aside, smallest_reachable, text_of

LOWER = bytes(range(65)) + bytes(range(97, 123)) + bytes(range(91, 256))
SEED = 42
#: Larger shards are dealt again by their remaining bits before a tree is built.
SHARD = 4096


def shingle_hashes(data: bytes, words: int) -> np.ndarray:
    """XXH64 of each run of ``words`` words (the whole sequence if fewer, nothing if none), A-Z lowered."""
    ws = data.translate(LOWER).split()
    if not ws:
        return np.zeros(0, np.uint64)
    joined = b" ".join(ws)
    n = max(1, len(ws) - words + 1)
    if n == 1:
        return np.array([xxhash.xxh64_intdigest(joined, SEED)], np.uint64)
    ends = np.cumsum(np.fromiter(map(len, ws), np.int64, len(ws)) + 1) - 1
    starts = np.r_[0, ends[:-1] + 1][:n].tolist()
    pieces = [joined[s:e] for s, e in zip(starts, ends[words - 1 :].tolist(), strict=True)]
    return np.fromiter(map(xxhash.xxh64_intdigest, pieces, repeat(SEED)), np.uint64, n)


_BYTE_BITS = None


def majority(h: np.ndarray) -> int:
    """64 bits, each set where over half of ``h`` have it."""
    if not len(h):
        return 0
    total = np.zeros(64, np.int64)
    for k in range(0, len(h), 8192):
        part = np.ascontiguousarray(h[k : k + 8192]).view(np.uint8).reshape(-1, 8)
        total += np.unpackbits(part, axis=1, bitorder="little").sum(axis=0, dtype=np.uint16)
    return int(np.packbits(total * 2 > len(h), bitorder="little").view(np.uint64)[0])


def _lane(h: np.ndarray, k: int) -> np.ndarray:
    if not k:
        return h
    with np.errstate(over="ignore"):
        x = (h + np.uint64(k * 0x9E3779B97F4A7C15 & (1 << 64) - 1)) * np.uint64(0xBF58476D1CE4E5B9)
        x ^= x >> np.uint64(29)
        x *= np.uint64(0x94D049BB133111EB)
        return x ^ (x >> np.uint64(32))


def _signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def fingerprints(docs: DataFrame, words: int = 3, lanes: int = 1) -> DataFrame:
    """doc_id and fps: ``lanes`` 64-bit fingerprints as longs, the first from the shingle hashes themselves, others from remixed ones."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            flat = []
            for t in b.column(1):
                h = shingle_hashes(t.as_py().encode(), words)
                flat += [_signed(majority(_lane(h, k))) for k in range(lanes)]
            values = pa.array(flat, pa.int64())
            fps = pa.ListArray.from_arrays(pa.array(range(0, len(flat) + 1, lanes), pa.int32()), values)
            yield pa.RecordBatch.from_arrays([b.column(0), fps], ["doc_id", "fps"])

    return docs.select("doc_id", text_of().alias("text")).mapInArrow(run, "doc_id long, fps array<long>")


class BKTree:
    """Fingerprints as nodes; a child's key is its Hamming distance to its parent."""

    def __init__(self, radius: int):
        self.radius, self.values, self.children = radius, [], []

    def add(self, x: int) -> list[int]:
        """Nodes within the radius of ``x``; then ``x`` becomes a node."""
        found = self.near(x)
        self.insert(x)
        return found

    def near(self, x: int) -> list[int]:
        if not self.values:
            return []
        r, values, children, found, stack = self.radius, self.values, self.children, [], [0]
        while stack:
            k = stack.pop()
            d = (values[k] ^ x).bit_count()
            if d <= r:
                found.append(k)
            kids = children[k]
            if len(kids) <= 2 * r + 1:
                for e, c in kids.items():
                    if -r <= e - d <= r:
                        stack.append(c)
            else:
                for e in range(d - r, d + r + 1):
                    if e in kids:
                        stack.append(kids[e])
        return found

    def insert(self, x: int) -> None:
        k, new = 0, len(self.values)
        self.values.append(x)
        self.children.append({})
        while new:
            d = (self.values[k] ^ x).bit_count()
            if d not in self.children[k]:
                self.children[k][d] = new
                return
            k = self.children[k][d]


def _find(up: list[int], i: int) -> int:
    while up[i] != i:
        up[i] = up[up[i]]
        i = up[i]
    return i


def shard_links(values: list[int], radius: int) -> list[tuple[int, int]]:
    """Links that join the same components as all pairs within the radius do: one for each node but the first of a component."""
    tree, up = BKTree(radius), list(range(len(values)))
    for i, v in enumerate(values):
        for k in tree.add(v & (1 << 64) - 1):
            a, b = _find(up, i), _find(up, k)
            up[max(a, b)] = min(a, b)
    return [(values[i], values[r]) for i in range(len(values)) if (r := _find(up, i)) != i]


def _bit_range(col, low: int, n: int):
    return F.shiftrightunsigned(col, low).bitwiseAND(F.lit((1 << n) - 1))


def _spans(bits: int, parts: int) -> list[tuple[int, int]]:
    cuts = [bits * k // parts for k in range(parts + 1)]
    return [(cuts[k], cuts[k + 1] - cuts[k]) for k in range(parts)]


def links_within(distinct: DataFrame, radius: int = 2) -> DataFrame:
    """(a, b) of fingerprints: joins exactly the components of "differs in at most ``radius`` bits". ``distinct`` has one column fp.

    A shard above SHARD members is dealt again: its fingerprints agree in one block, so the others split the rest into radius + 1 parts each.
    Dealing goes on until shards are small or bits run out.
    """

    def trees(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = [x for vs in b.column(0) for x in shard_links(vs.as_py(), radius)]
            yield pa.RecordBatch.from_arrays([pa.array([x[0] for x in out], pa.int64()), pa.array([x[1] for x in out], pa.int64())], ["a", "b"])

    parts = []
    # key: what the shard has in common; the bits still free are dealt evenly, so a level needs only its depth.
    level = distinct.select("fp", F.explode(F.array(*(F.struct(F.lit(i).alias("i"), _bit_range(F.col("fp"), low, n).alias("v")) for i, (low, n) in enumerate(_spans(64, radius + 1))))).alias("s")).select("fp", F.xxhash64("s.i", "s.v").alias("key"), F.array("s.i").alias("path"))
    for depth in range(4):
        sizes = level.groupBy("key").count().where("count > 1")
        big = durable(sizes.where(F.col("count") > SHARD)) if depth < 3 else None
        small = level if big is None else level.join(big, "key", "left_anti")
        parts.append(small.groupBy("key").agg(F.collect_list("fp").alias("vs")).where(F.size("vs") > 1).select("vs").mapInArrow(trees, "a long, b long"))
        if big is None or big.isEmpty():
            break
        # Each finer part: every (radius + 1) ** 2-th bit pattern of the bits outside the agreed block.
        n = (radius + 1) ** (depth + 2)
        finer = [F.struct(F.lit(i).alias("i"), F.xxhash64(*(_bit_range(F.col("fp"), low, w) for low, w in _spans(64, n)[i % (radius + 1) :: radius + 1])).alias("v")) for i in range(radius + 1)]
        level = level.join(big.select("key"), "key", "left_semi").select("fp", "key", "path", F.explode(F.array(*finer)).alias("s")).select("fp", F.xxhash64("key", "s.i", "s.v").alias("key"), F.concat("path", F.array("s.i")).alias("path"))
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def components(docs: DataFrame, words: int = 3, radius: int = 2) -> DataFrame:
    """doc_id, fingerprint (16 hex digits), component_id (smallest doc_id reachable by links of at most ``radius`` bits).

    Equal fingerprints meet first, so copies never form pairs. Null ids take no part in naming a component (null only if all are);
    texts without words have fingerprint zero and are linked like any other.
    """
    fps = durable(fingerprints(docs, words).select("doc_id", F.col("fps")[0].alias("fp")))
    own = fps.groupBy("fp").agg(F.min("doc_id").alias("low"))
    roots = smallest_reachable(links_within(own.select("fp"), radius))
    member = own.join(roots.withColumnRenamed("node", "fp"), "fp", "left").withColumn("root", F.coalesce("root", "fp"))
    low = member.groupBy("root").agg(F.min("low").alias("component_id"))
    names = member.join(low, "root").select("fp", "component_id")
    return fps.join(names, "fp").select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


#: Longs of a set's bitmap; each shingle sets one bit.
MARKS = 8
#: Counters of the sketch that orders shingles, rare before common, and how many of them make a row.
COUNTERS, BLOCK = 1 << 20, 1 << 12


def bitmap(s: np.ndarray) -> np.ndarray:
    bits = np.zeros(64 * MARKS, bool)
    bits[(s >> np.uint64(40)) % np.uint64(64 * MARKS)] = True
    return np.packbits(bits, bitorder="little").view(np.int64)


def shingle_sets(docs: DataFrame, words: int, *also: str) -> DataFrame:
    """Columns ``also`` (longs), key, s, fp and marks: the distinct shingle hashes of the text in order, a hash of them all, their fingerprint and their bitmap."""
    kinds = ", ".join(f"{c} long" for c in also)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            sets = [np.unique(shingle_hashes(t.as_py().encode(), words)) for t in b.column(0)]
            ends = np.cumsum([0, *map(len, sets)])
            flat = np.concatenate([*sets, np.zeros(0, np.uint64)]).view(np.int64)
            keys = pa.array([_signed(xxhash.xxh64_intdigest(s.tobytes(), SEED)) for s in sets], pa.int64())
            fps = pa.array([_signed(majority(s)) for s in sets], pa.int64())
            yield pa.RecordBatch.from_arrays([*b.columns[1:], keys, pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(flat, pa.int64())), fps, pa.array([bitmap(s) for s in sets], pa.list_(pa.int64()))], [*also, "key", "s", "fp", "marks"])

    return docs.select(text_of().alias("text"), *also).mapInArrow(run, f"{kinds}{', ' if kinds else ''}key long, s array<long>, fp long, marks array<long>")


def _sets_once(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, np.ndarray]]:
    """(key, set) of rows (key, s), each key once a task."""
    seen = set()
    for b in batches:
        at, flat = b.column(1).offsets.to_numpy(), b.column(1).values.to_numpy().view(np.uint64)
        for i, key in enumerate(b.column(0).to_pylist()):
            if key not in seen:
                seen.add(key)
                yield key, flat[at[i] : at[i + 1]]


def shingle_counts(sets: DataFrame) -> np.ndarray:
    """How many sets hold shingles of each of COUNTERS classes. Its size does not grow with the data; it only orders shingles, so collisions cost time, never links."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        n = np.zeros(COUNTERS, np.int64)
        for _, s in _sets_once(batches):
            np.add.at(n, (s % np.uint64(COUNTERS)).astype(np.int64), 1)
        rows = n.reshape(-1, BLOCK)
        at = np.flatnonzero(rows.any(axis=1))
        yield pa.RecordBatch.from_arrays([pa.array(at, pa.int64()), pa.array([rows[i].tobytes() for i in at], pa.binary())], ["block", "n"])

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = {}
        for b in batches:
            for i, x in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                total[i] = total.get(i, 0) + np.frombuffer(x, np.int64)
        yield pa.RecordBatch.from_arrays([pa.array(list(total), pa.int64()), pa.array([np.minimum(x, (1 << 31) - 1).astype(np.int32).tobytes() for x in total.values()], pa.binary())], ["block", "n"])

    out = np.zeros((COUNTERS // BLOCK, BLOCK), np.int32)
    for r in sets.select("key", "s").mapInArrow(count, "block long, n binary").repartition("block").mapInArrow(add, "block long, n binary").collect():
        out[r["block"]] = np.frombuffer(r["n"], np.int32)
    return out.ravel()


def shared_prefixes(sets: DataFrame, permille: int) -> DataFrame:
    """(token, key, n, i): of each set of n shingles, its i-th in the common order, for so many that two sets of that similarity share one; shingles in one prefix only are left out."""
    counts, names = shingle_counts(sets), ["token", "key", "n", "i"]
    kind = ", ".join(f"{c} long" for c in names)

    def batch(cols) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in cols], names)

    def prefixes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size = [], 0
        for key, s in _sets_once(batches):
            n = len(s)
            if not n:
                continue
            p = n - (n * permille + 999) // 1000 + 1
            token = s[np.lexsort((s, counts[(s % np.uint64(COUNTERS)).astype(np.int64)]))[:p]].view(np.int64)
            held.append(np.stack([token, np.full(p, key), np.full(p, n), np.arange(p)]))
            size += p
            if size > 50_000:
                yield batch(np.concatenate(held, axis=1))
                held, size = [], 0
        if held:
            yield batch(np.concatenate(held, axis=1))

    def met(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Rows come sorted by token and key. The last one waits for the next batch: ``said`` tells whether it has gone out."""
        last, said = None, False
        for b in batches:
            x = np.stack([c.to_numpy() for c in b.columns])
            if last is not None:
                x = np.concatenate([last, x], axis=1)
            new = np.r_[True, (x[:2, 1:] != x[:2, :-1]).any(axis=0)]
            x = x[:, new]
            if not x.shape[1]:
                continue
            same = x[0, 1:] == x[0, :-1]
            out = np.r_[said, same] | np.r_[same, False]
            goes = out.copy()
            goes[0] &= not said
            if goes.any():
                yield batch(x[:, goes])
            last, said = x[:, -1:], bool(out[-1])

    dealt = sets.select("key", "s").mapInArrow(prefixes, kind).repartition("token").sortWithinPartitions("token", "key")
    return dealt.mapInArrow(met, kind)


def fingerprint_pairs(sets: DataFrame, radius: int = 3) -> DataFrame:
    """(a, b) of keys whose fingerprints are equal, or tied by BK-trees within ``radius`` bits: as many pairs as join the same components, one by key."""
    own = durable(sets.groupBy("fp").agg(F.min("key").alias("low")))
    equal = sets.select("fp", "key").distinct().join(own, "fp").where("key <> low").select(F.col("low").alias("a"), F.col("key").alias("b"))
    name = lambda c: own.select(F.col("fp").alias(c), F.col("low").alias(f"{c}_key"))
    near = links_within(own.select("fp"), radius).join(name("a"), "a").join(name("b"), "b").select(F.col("a_key").alias("a"), F.col("b_key").alias("b"))
    return equal.unionByName(near).select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()


def near_groups(sets: DataFrame, similarity: float = 0.8) -> DataFrame:
    """(key, group): the components of "Jaccard similarity of the shingle sets is at least ``similarity``", from rows (key, s, fp); lone sets are left out.

    Very near copies are found by fingerprints and BK-trees. That alone would lose pairs near the threshold, so an exact join completes it: similar sets share a shingle among
    their rarest ones, all pairs that share one are candidates, and each pair, from either source, is held against the sets themselves. What is already
    tied needs no test: after the trees every set meets one centre of each shingle it shares, first the same wherever it can be, then others for each shingle, so a group of m near copies costs
    about m tests; then all candidates that are still in different components are tested. No link is lost.
    """
    t = round(similarity * 1000)
    shared = durable(shared_prefixes(sets, t))
    marks = durable(sets.select("key", "marks").dropDuplicates(["key"]))
    # Shingles beyond the first at their bit: what two sets have in common is at most the bits in common and the fewer of these.
    shared = shared.join(marks, "key").withColumn("x", F.col("n") - sum(F.bit_count(F.col("marks")[k]) for k in range(MARKS)))
    #: Sizes allow the similarity, and so do the places if this is the first shingle in common.
    may = (F.least(F.col("n") - F.col("i"), F.col("n2") - F.col("i2")) * (1000 + t) >= t * (F.col("n") + F.col("n2"))) & (F.least("n", "n2") * 1000 >= t * F.greatest("n", "n2")) & (F.col("c") != F.col("c2"))
    common = sum(F.bit_count(F.col("marks")[k].bitwiseAND(F.col("marks2")[k])) for k in range(MARKS)) + F.least("x", "x2")
    may = may & (common * (1000 + t) >= t * (F.col("n") + F.col("n2")))
    links, groups = None, None

    def tied(pairs: DataFrame) -> None:
        nonlocal links, groups
        # Only sets of some pair move; both joins read one exchange.
        ends = pairs.select(F.explode(F.array("a", "b")).alias("key")).distinct()
        held = sets.select("key", "s").join(ends, "key", "left_semi").dropDuplicates(["key"])
        a, b = (held.select(F.col("key").alias(c), F.col("s").alias(f"s{c}")) for c in "ab")
        both = F.size(F.array_intersect("sa", "sb"))
        found = durable(pairs.join(a, "a").join(b, "b").where(both * (1000 + t) >= t * (F.size("sa") + F.size("sb"))).select("a", "b"))
        links = found if links is None else links.unionByName(found)
        groups = durable(smallest_reachable(links).select(F.col("node").alias("key"), F.col("root").alias("group")))

    pairs = durable(fingerprint_pairs(sets))
    if not pairs.isEmpty():
        tied(pairs)
    for seed in (1, 2, 3, 4, None):
        at = shared.withColumn("c", F.col("key")) if groups is None else shared.join(groups, "key", "left").withColumn("c", F.coalesce("group", "key")).drop("group")
        mixed = at.groupBy("token").agg(F.min("c").alias("lo"), F.max("c").alias("hi"), F.min(F.struct(F.xxhash64(F.lit(seed), F.lit(0) if seed == 1 else F.col("token"), F.col("key")), F.col("key").alias("key2"), F.col("n").alias("n2"), F.col("i").alias("i2"), F.col("c").alias("c2"), F.col("x").alias("x2"), F.col("marks").alias("marks2"))).alias("m")).where("lo != hi")
        other = mixed.select("token", "m.key2", "m.n2", "m.i2", "m.c2", "m.x2", "m.marks2") if seed else at.join(mixed.select("token"), "token", "left_semi").select("token", *(F.col(c).alias(c + "2") for c in ("key", "n", "i", "c", "x", "marks")))
        once = F.lit(True) if seed else F.col("key") < F.col("key2")
        pairs = durable(at.join(other, "token").where(may & once).select(F.least("key", "key2").alias("a"), F.greatest("key", "key2").alias("b")).distinct())
        if pairs.isEmpty():
            if seed:
                continue
            break
        tied(pairs)
    return groups if groups is not None else sets.sparkSession.createDataFrame([], "key long, group long")


def keep_one(docs: DataFrame, words: int = 5, similarity: float = 0.8) -> DataFrame:
    """One row of each near-duplicate group: the one with the smallest doc_id (null last), then the smallest hash of its text and of the whole row. All columns stay.

    Texts without any word are one group. Repeated rows count as copies.
    """
    packed = set_aside(docs, "doc_id", "text").withColumn("_t", F.xxhash64(text_of())).withColumn("_r", F.xxhash64("doc_id", "text", F.to_json(F.struct("_rest"))))
    sets = durable(shingle_sets(packed, words, "doc_id", "_t", "_r"))
    groups = near_groups(sets, similarity)
    rows = durable(sets.select("doc_id", "_t", "_r", "key").distinct().join(groups, "key", "left"))
    discard(sets)
    low = rows.groupBy(F.coalesce("group", "key").alias("_g")).agg(F.min(F.struct(F.col("doc_id").isNull().alias("z"), "doc_id", "_t", "_r")).alias("m")).select("m.doc_id", "m._t", "m._r")
    # Only equal rows meet the same winner, and equal rows are of one group: the join's partitions serve to keep one of them.
    whose = lambda x: x.withColumn("_z", F.col("doc_id").isNull()).withColumn("_i", F.coalesce("doc_id", F.lit(0)))
    names = ["_z", "_i", "_t", "_r"]
    kept = whose(packed).join(whose(low).select(*names), names).dropDuplicates(names)
    return kept.select(*brought_back(docs, "doc_id", "text"))
