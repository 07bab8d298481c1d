"""Full evaluation of many queries at once: what moves is a row for each entity and each package, never one for each query of them."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.scoring import Scoring
from ..model import Corpus, Query, local
from ..storage import durable
from .exact import best, term_scores


def workload_topk(corpus: Corpus, queries: list[Query]) -> DataFrame:
    """``exact_topk`` under the default scoring: sums over documents, the least of a type's terms (0 if one is not met), the sum of a package's members.

    Each entity carries its term scores; each package meets those of its members once and is scored for every query. A batch of packages passes on each query's k best, so the last
    step orders k rows a query and batch.
    """
    types, keys = corpus.types, corpus.keys
    place = {t: {w: i for i, w in enumerate(sorted({w for q in queries for w in q.words[t]}))} for t in types}
    plain = [Query(q.query_id, q.k, q.words) for q in queries]
    at = local(corpus.spark, [(t, w, i) for t in types for w, i in place[t].items()], "etype string, term string, i int")
    s = durable(term_scores(corpus, plain, Scoring()).join(F.broadcast(at), ["etype", "term"]).groupBy("etype", "entity_id").agg(F.collect_list("i").alias("i"), F.collect_list("s").alias("s")))
    x = corpus.associations
    for n, (t, k) in enumerate(zip(types, keys, strict=True)):
        x = x.join(s.where(F.col("etype") == t).select(F.col("entity_id").alias(k), F.col("i").alias(f"i{n}"), F.col("s").alias(f"s{n}")), k)
    x = x.select(*keys, *(c for n in range(len(types)) for c in (f"i{n}", f"s{n}")))
    asked = [(q.query_id, q.k, [sorted({place[t][w] for w in q.words[t]}) for t in types]) for q in queries]
    widths = [len(place[t]) for t in types]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            ids = [b.column(j).to_numpy() for j in range(len(widths))]
            scores, met = [], []
            for n, width in enumerate(widths):
                i, v = b.column(len(widths) + 2 * n), b.column(len(widths) + 2 * n + 1)
                row = np.repeat(np.arange(b.num_rows), np.diff(i.offsets.to_numpy()))
                m, p = np.zeros((width, b.num_rows), np.int64), np.zeros((width, b.num_rows), bool)
                m[i.flatten().to_numpy(), row], p[i.flatten().to_numpy(), row] = v.flatten().to_numpy(), True
                scores.append(m), met.append(p)
            out: list[list[np.ndarray]] = [[] for _ in range(len(ids) + 2)]
            for query_id, k, terms in asked:
                total, valid = np.zeros(b.num_rows, np.int64), np.ones(b.num_rows, bool)
                for m, p, ts in zip(scores, met, terms, strict=True):
                    valid &= p[ts].any(axis=0)
                    total += m[ts].min(axis=0) * p[ts].all(axis=0)
                rows = np.flatnonzero(valid)
                if len(rows) > k:
                    rows = rows[total[rows] >= np.partition(total[rows], -k)[-k]]
                    rows = rows[np.lexsort((*(x[rows] for x in reversed(ids)), -total[rows]))[:k]]
                for c, v in zip(out, (np.full(len(rows), query_id, np.int64), *(x[rows] for x in ids), total[rows]), strict=True):
                    c.append(v)
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c), pa.int64()) for c in out], ["query_id", *keys, "score"])

    pk = x.mapInArrow(run, "query_id long, " + ", ".join(f"{k} long" for k in keys) + ", score long")
    return best(pk, keys, queries)
