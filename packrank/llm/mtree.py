"""Exact top-k search by inner product with M-trees.

Vectors become integers and are lifted onto a sphere, where a larger inner product is a smaller distance. Each block of rows gets its own tree of pages: a routing entry keeps its centre,
covering radius and distance to its parent. Search is best first; stored parent distances rule entries out before any distance to them is computed.
"""

from __future__ import annotations

import heapq
import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

#: Rows of a block (one tree), rows of a leaf page, queries handed to a block at once.
BLOCK, PAGE, QUERIES = 8192, 256, 4096


def integer_vectors(df: DataFrame, scale: int = 256) -> DataFrame:
    """vec_id and v (array of longs: floor of scale times each component as double). Vectors that are null or hold a null or non-finite component are left out, and so are rows without id."""
    bad = lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf"))
    v = F.transform("embedding", lambda x: F.floor(x.cast("double") * scale).cast("long"))
    return df.where(F.col("vec_id").isNotNull() & F.col("embedding").isNotNull()).where(~F.exists("embedding", bad)).select("vec_id", v.alias("v"))


class MTree:
    """Bulk-loaded, two kinds of pages: leaves of rows, and routing pages above them.

    Distances are those between lifted vectors: d(x, y)^2 = 2 (big - <x, y> - sqrt((big - |x|^2) (big - |y|^2))), ``big`` the largest squared norm. Queries are scaled
    onto no sphere; for them d^2 = |q|^2 + big - 2 <q, x> with a zero last component, so order by distance is order by inner product.
    """

    def __init__(self, ids: np.ndarray, rows: np.ndarray, page: int = PAGE, fan: int = 16, seed: int = 5):
        x = rows.astype(np.float64)
        norms = (x * x).sum(axis=1)
        self.big = float(norms.max(initial=0.0))
        self.x = np.c_[x, np.sqrt(np.maximum(self.big - norms, 0.0))]
        self.ids, self.page, self.fan = ids, page, fan
        self.rng = np.random.default_rng(seed)
        #: By node: centre, radius, distance to the parent's centre, children (routing) or rows (leaf).
        self.centre, self.radius, self.up, self.kids, self.rows, self.row_up = [], [], [], [], [], []
        self.root = self._build(np.arange(len(ids)), None) if len(ids) else -1

    def _dist(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        return np.sqrt(np.maximum(((a - b) ** 2).sum(axis=-1), 0.0))

    def _build(self, members: np.ndarray, parent) -> int:
        pts = self.x[members]
        centre = pts[int(self._dist(pts, pts.mean(axis=0)).argmin())]
        d = self._dist(pts, centre)
        node = len(self.centre)
        self.centre.append(centre)
        self.radius.append(float(d.max()))
        self.up.append(0.0 if parent is None else float(self._dist(centre, parent)))
        self.kids.append([]), self.rows.append(None), self.row_up.append(None)
        # Equal rows can't be told apart by distance and stay in one page however many they are.
        if len(members) <= self.page or self.radius[node] == 0:
            order = np.argsort(d, kind="stable")
            self.rows[node], self.row_up[node] = members[order], d[order]
            return node
        pick = [int(self.rng.integers(len(members)))]
        gap = self._dist(pts, pts[pick[0]])
        while len(pick) < min(self.fan, math.ceil(len(members) / self.page) + 1) and gap.max() > 0:
            pick.append(int(gap.argmax()))
            gap = np.minimum(gap, self._dist(pts, pts[pick[-1]]))
        near = ((pts * pts).sum(1)[:, None] - 2 * pts @ pts[pick].T + (pts[pick] ** 2).sum(1)).argmin(axis=1)
        for j in range(len(pick)):
            part = members[near == j]
            if len(part):
                self.kids[node].append(self._build(part, centre))
        kids = self.kids[node]
        self.rows[node] = np.array(kids)
        self.row_up[node] = (np.array([self.up[c] for c in kids]), np.array([self.radius[c] for c in kids]), np.array([self.centre[c] for c in kids]))
        return node

    def search(self, q: np.ndarray, k: int, skip: int, counter: list | None = None) -> list[tuple[int, int]]:
        """(score, vec_id) of the k largest integer inner products, ties to the smaller id; the row ``skip`` takes no part."""
        if self.root < 0 or k < 1:
            return []
        qx = np.r_[q.astype(np.float64), 0.0]
        own = float(qx @ qx) + self.big
        slack = 1e-6 * (1 + own)
        best: list[tuple[int, int]] = []  # heap of (score, -id)
        dq = math.sqrt(max(0.0, float(((qx - self.centre[self.root]) ** 2).sum())))
        todo = [(max(0.0, dq - self.radius[self.root]), self.root, dq)]
        reach = math.inf
        while todo:
            low, node, d = heapq.heappop(todo)
            if low > reach:
                break
            if self.kids[node]:
                up, radius, centres = self.row_up[node]
                may = np.flatnonzero(np.abs(d - up) - radius <= reach)
                if counter is not None:
                    counter[0] += len(may)
                dist = np.sqrt(np.maximum(((centres[may] - qx) ** 2).sum(axis=1), 0.0))
                lows = np.maximum(dist - radius[may], 0.0)
                for j in np.flatnonzero(lows <= reach).tolist():
                    heapq.heappush(todo, (float(lows[j]), self.kids[node][int(may[j])], float(dist[j])))
                continue
            rows, up = self.rows[node], self.row_up[node]
            lo, hi = np.searchsorted(up, d - reach), np.searchsorted(up, d + reach, side="right")
            rows = rows[lo:hi]
            if counter is not None:
                counter[0] += len(rows)
            scores = self.x[rows, :-1] @ qx[:-1]  # whole numbers below 2 ** 53: exact
            ids = self.ids[rows]
            if len(best) == k:
                keep = scores >= best[0][0]
                scores, ids = scores[keep], ids[keep]
            for s, i in zip(scores.tolist(), ids.tolist(), strict=True):
                if i == skip:
                    continue
                if len(best) < k:
                    heapq.heappush(best, (int(s), -i))
                elif (int(s), -i) > best[0]:
                    heapq.heapreplace(best, (int(s), -i))
            if len(best) == k:
                reach = math.sqrt(max(0.0, own - 2 * best[0][0] + slack))
        return [(s, -i) for s, i in sorted(best, reverse=True)]


def top_inner(vectors: DataFrame, queries: DataFrame, k: int = 5, block: int = BLOCK, queries_at_once: int = QUERIES) -> DataFrame:
    """query_id, rank, vec_id, score: each query's k best rows other than itself, all if there are fewer. Vectors meet those of their own length only.

    Rows are dealt into blocks by a hash and each block meets the queries a batch at a time, so no task holds more than a block and a batch. A block's tree is built
    by the task that searches it, so a lost executor costs that task alone. Repeated ids with other vectors count as rows of their own.
    """
    n, m = vectors.count(), queries.count()
    blocks, batches = max(1, math.ceil(n / block)), max(1, math.ceil(m / queries_at_once))
    v = vectors.select((F.pmod(F.xxhash64("vec_id", "v"), F.lit(blocks))).cast("int").alias("b"), F.explode(F.sequence(F.lit(0), F.lit(batches - 1))).alias("c"), "vec_id", "v")
    q = queries.select(F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))).alias("b"), F.pmod(F.xxhash64("vec_id"), F.lit(batches)).cast("int").alias("c"), "vec_id", "v")

    def run(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        out = []
        if len(left) and len(right):
            left = left.sort_values("vec_id", kind="stable")
            for wide, rows in left.groupby(left.v.map(len)):
                asked = right[right.v.map(len) == wide]
                if not wide or not len(asked):
                    out += [(i, j, 0) for i in asked.vec_id for j in [x for x in rows.vec_id if x != i][:k]]
                    continue
                tree = MTree(rows.vec_id.to_numpy(), np.stack(rows.v.to_numpy()))
                for i, x in zip(asked.vec_id, asked.v, strict=True):
                    out += [(i, j, s) for s, j in tree.search(np.asarray(x), k, i)]
        return pd.DataFrame(out, columns=["query_id", "vec_id", "score"]).astype("int64")

    found = v.groupBy("b", "c").cogroup(q.groupBy("b", "c")).applyInPandas(run, "query_id long, vec_id long, score long")
    w = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


OP4_SQL = r"""
WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: floor(x::DOUBLE * 256)) AS v FROM embeddings WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (SELECT q.vec_id AS query_id, x.vec_id, list_dot_product(q.v, x.v)::BIGINT AS score FROM v q JOIN v x ON q.vec_id % 50 = 0 AND q.vec_id <> x.vec_id),
r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id)::INT AS rank FROM s)
SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 5
"""
