"""Removal of every byte that a string of ``span`` bytes covers which also starts anywhere else.

Windows meet by content-defined anchors. Contexts of an anchor that are equal as a whole settle by counting; the few that differ from others of
their anchor go, a bounded chunk at a time, through a suffix array built by linear grouping. Only keys, and the bytes of those few contexts, move.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .anchors import anchors
from .common import MAX_LONG, brought_back, discard, durable, set_aside, text_of
from .suffix import repeated_windows

SPAN = 400
#: Bytes of contexts that one suffix array is built over, at least; an anchor's contexts stay together.
CHUNK = 6_000_000
#: An anchor with more different contexts than this is settled by counting its windows across the cluster instead.
CROWD = 30_000


def _keyed(docs: DataFrame) -> DataFrame:
    return docs.select(F.coalesce("doc_id", F.lit(MAX_LONG)).alias("d"), F.xxhash64(text_of()).alias("v1"), F.xxhash64(F.lit(1), text_of()).alias("v2"), text_of().alias("text"))


def _places(span: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            d, v1, v2, text = (b.column(k) for k in range(4))
            cols: list[list] = [[] for _ in range(8)]
            for i in range(b.num_rows):
                data = text[i].as_py().encode()
                if len(data) < span:
                    continue
                h, p, f, last = anchors(np.frombuffer(data, np.uint8), span)
                f, off, w = f.tolist(), (p - f).tolist(), (last - f + 1).tolist()
                cols[1] += [xxhash.xxh64_intdigest(data[s : s + k + span - 1], o) - (1 << 63) for s, o, k in zip(f, off, w, strict=True)]
                cols[0] += h.view(np.int64).tolist()
                n = len(f)
                for c, x in zip(cols[2:5], (d[i].as_py(), v1[i].as_py(), v2[i].as_py()), strict=True):
                    c += [x] * n
                cols[5] += f
                cols[6] += off
                cols[7] += w
                if len(cols[0]) > 100_000:
                    yield _batch(cols)
                    cols = [[] for _ in range(8)]
            yield _batch(cols)

    return run


_PLACES = "h long, g long, d long, v1 long, v2 long, p int, o int, w int"


def _batch(cols: list[list]) -> pa.RecordBatch:
    kinds = [pa.int64()] * 5 + [pa.int32()] * 3
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds, strict=True)], ["h", "g", "d", "v1", "v2", "p", "o", "w"])


def _contexts(span: int):
    """Cuts the asked contexts out of whole texts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for i in range(b.num_rows):
                data = b.column(0)[i].as_py().encode()
                v1, v2 = b.column(1)[i].as_py(), b.column(2)[i].as_py()
                asked = b.column(3)[i].as_py()
                for j in range(0, len(asked), 5_000):
                    part = asked[j : j + 5_000]
                    cols = [[x[k] for x in part] for k in ("h", "g", "p", "o", "w", "single")]
                    ctx = [data[x["p"] : x["p"] + x["w"] + span - 1] for x in part]
                    yield pa.RecordBatch.from_arrays(
                        [pa.array(cols[0], pa.int64()), pa.array(cols[1], pa.int64()), pa.array([v1] * len(part), pa.int64()), pa.array([v2] * len(part), pa.int64()), *(pa.array(c, pa.int32()) for c in cols[2:5]), pa.array(cols[5], pa.bool_()), pa.array(ctx, pa.binary())],
                        ["h", "g", "v1", "v2", "p", "o", "w", "single", "ctx"],
                    )

    return run


def _runs(flags: np.ndarray) -> list[tuple[int, int]]:
    x = np.flatnonzero(np.diff(np.r_[0, flags.astype(np.int8), 0]))
    return list(zip(x[::2].tolist(), x[1::2].tolist(), strict=True))


def _settle(span: int, block: int):
    """Rows come grouped by anchor. A chunk closes at the first new anchor after CHUNK bytes."""

    def close(rows: list[tuple]) -> pa.RecordBatch:
        seen, kept = set(), []
        for r in rows:  # the same context comes twice where a document row is repeated
            if (r[0], r[1]) not in seen:
                seen.add((r[0], r[1]))
                kept.append(r)
        out: list[list] = [[], [], [], []]
        hits = repeated_windows([r[8] for r in kept], [r[5] for r in kept], [r[6] for r in kept], span, block)
        for r, hit in zip(kept, hits, strict=True):
            if r[7] and hit.any():
                for s, e in _runs(hit):
                    for c, x in zip(out, (r[2], r[3], r[4] + s, e - s + span - 1), strict=True):
                        c.append(x)
        return pa.RecordBatch.from_arrays([pa.array(out[0], pa.int64()), pa.array(out[1], pa.int64()), pa.array(out[2], pa.int32()), pa.array(out[3], pa.int32())], ["v1", "v2", "s", "n"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows, size = [], 0
        for b in batches:
            for r in zip(*(c.to_pylist() for c in b.columns), strict=True):
                if size > CHUNK and r[0] != rows[-1][0]:
                    yield close(rows)
                    rows, size = [], 0
                rows.append(r)
                size += len(r[8])
        if rows:
            yield close(rows)

    return run


def _crowded(ctx: DataFrame, span: int) -> DataFrame:
    """Windows of anchors with very many contexts: each one's offset and hashes are counted across the cluster. Partial counts come first."""
    w = ctx.select("h", "v1", "v2", "p", "o", "single", "ctx", F.explode(F.sequence(F.lit(0), F.col("w") - 1)).alias("x")).dropDuplicates(["h", "v1", "v2", "p", "x"])
    w = w.withColumn("win", F.substring(F.col("ctx"), F.col("x") + 1, F.lit(span))).select("h", (F.col("o") - F.col("x")).alias("k"), F.xxhash64("win").alias("a"), F.xxhash64(F.lit(1), "win").alias("b"), "v1", "v2", (F.col("p") + F.col("x")).alias("s"), "single")
    many = w.groupBy("h", "k", "a", "b").count().where("count > 1").drop("count")
    return w.where("single").join(many, ["h", "k", "a", "b"], "left_semi").select("v1", "v2", F.col("s").cast("int").alias("s"), F.lit(span).alias("n"))


def repeated_spans(docs: DataFrame, span: int = SPAN, block: int = 50) -> DataFrame:
    """(v1, v2, spans): by hashes of a text, byte ranges (start, length) in it that repeated windows cover. Ranges may overlap.

    Each step is written before the next begins and its sources go then, so shuffles of keys, of contexts and of texts are never on disk together.
    """
    keyed = _keyed(docs)
    # Long texts are spread before they are worked on; the shuffle moves keys later, not texts.
    places = durable(keyed.where(F.octet_length("text") >= span).mapInArrow(_places(span), _PLACES))
    ctx = places.groupBy("h", "g").agg(F.count("*").alias("c"), F.min(F.struct("d", "v1", "v2", "p", "o", "w")).alias("r"))
    per = ctx.groupBy("h").agg(F.sum("c").alias("all"), F.count("*").alias("kinds")).where("all > 1")
    full = durable(ctx.join(per, "h").select("h", "g", "c", "kinds", "r"))
    whole = durable(places.join(full.where("c > 1").select("h", "g"), ["h", "g"]).select("v1", "v2", F.col("p").alias("s"), (F.col("w") + span - 1).alias("n")))
    discard(places)
    ask = full.where("kinds > 1").select("h", "g", "kinds", (F.col("c") == 1).alias("single"), "r.*")
    lists = ask.groupBy("d", "v1", "v2").agg(F.collect_list(F.struct("h", "g", "p", "o", "w", "single")).alias("asked"))
    cut = keyed.join(lists, ["d", "v1", "v2"]).select("text", "v1", "v2", "asked").mapInArrow(_contexts(span), "h long, g long, v1 long, v2 long, p int, o int, w int, single boolean, ctx binary")
    cut = durable(cut)
    crowds = ask.where(F.col("kinds") > CROWD).select("h").distinct()
    parts = [whole]
    if crowds.isEmpty():
        rest = cut
    else:
        parts.append(_crowded(cut.join(crowds, "h", "left_semi"), span))
        rest = cut.join(crowds, "h", "left_anti")
    parts.append(rest.repartition("h").sortWithinPartitions("h").mapInArrow(_settle(span, block), "v1 long, v2 long, s int, n int"))
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    out = durable(out.groupBy("v1", "v2").agg(F.collect_set(F.struct("s", "n")).alias("spans")))
    discard(full, whole, cut)
    return out


def merged(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Maximal (start, end) runs of (start, length) ranges."""
    out: list[list[int]] = []
    for s, n in sorted(spans):
        if out and s <= out[-1][1]:
            out[-1][1] = max(out[-1][1], s + n)
        else:
            out.append([s, s + n])
    return [(s, e) for s, e in out]


def _apply(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        cols: list[list] = [[], [], [], []]
        for t, spans in zip(b.column(1), b.column(2), strict=True):
            data = t.as_py().encode()
            runs = merged([(x["s"], x["n"]) for x in spans.as_py() or ()])
            kept, at = hashlib.sha256(), 0
            for s, e in runs:
                kept.update(data[at:s])
                at = e
            kept.update(data[at:])
            for c, x in zip(cols, (len(data), sum(e - s for s, e in runs), len(runs), kept.hexdigest()), strict=True):
                c.append(x)
        yield pa.RecordBatch.from_arrays([b.column(0), *(pa.array(c, pa.int64()) for c in cols[:3]), pa.array(cols[3], pa.string())], ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"])


def _with_spans(docs: DataFrame, span: int, block: int) -> DataFrame:
    spans = repeated_spans(docs, span, block).select(F.col("v1").alias("_v1"), F.col("v2").alias("_v2"), F.col("spans").alias("_spans"))
    d = docs.withColumn("_v1", F.xxhash64(text_of())).withColumn("_v2", F.xxhash64(F.lit(1), text_of()))
    return d.join(spans, ["_v1", "_v2"], "left")


def removal_report(docs: DataFrame, span: int = SPAN, block: int = 50) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 for each row. Null text is empty; repeated rows count as places of their own."""
    j = _with_spans(docs.select("doc_id", "text"), span, block)
    return j.select("doc_id", text_of().alias("text"), "_spans").mapInArrow(_apply, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string")


def drop_repeated_substrings(docs: DataFrame, span: int = SPAN, block: int = 50) -> DataFrame:
    """``docs`` with ``kept``: the bytes of the text that stay (binary: a cut may fall inside a character)."""

    def keep(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = []
            for t, spans in zip(b.column(b.num_columns - 2), b.column(b.num_columns - 1), strict=True):
                data, at, parts = t.as_py().encode(), 0, []
                for s, e in merged([(x["s"], x["n"]) for x in spans.as_py() or ()]):
                    parts.append(data[at:s])
                    at = e
                out.append(b"".join(parts) + data[at:])
            yield pa.RecordBatch.from_arrays([*b.columns[:-2], pa.array(out, pa.binary())], [*b.schema.names[:-2], "kept"])

    j = _with_spans(set_aside(docs, "text"), span, block).select("text", "_rest", text_of().alias("_t"), "_spans")
    rest = j.schema["_rest"].dataType.simpleString()
    out = j.mapInArrow(keep, f"text string, _rest {rest}, kept binary")
    return out.select(*brought_back(docs, "text"), "kept")
