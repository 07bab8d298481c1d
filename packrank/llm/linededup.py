"""Removal of repeated runs of lines, cut at content-defined places.

All stays in DataFrame functions. A rolling hash over the hashes of neighbouring lines says where one chunk ends and the next begins, so an inserted
line moves cuts only near itself. What is looked for everywhere is a chunk of several lines, and each chunk with the line before or after it, so a passage
need not begin or end at a cut. Digests find what repeats; bytes are compared before anything goes.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import MAX_LONG, WORD_CHAR, brought_back, discard, durable, set_aside, text_of

#: Polynomial of the rolling hash. There is no cut where it is divisible by UNCUT: seven places in eight have one.
BASE, MODULUS, UNCUT = 1_000_003, 2_147_483_647, 8
#: A digest at over one place in HOT is joined by broadcast; there can be no more than HOT of them.
HOT = 1000


def _once(df: DataFrame, **cols) -> DataFrame:
    """``df`` with columns worked out once: a generator of one row keeps the planner from copying them into every use."""
    return df.withColumn("_once", F.explode(F.array(F.struct(*(c.alias(n) for n, c in cols.items()))))).select(*(c for c in df.columns if c not in cols), *(F.col("_once")[n].alias(n) for n in cols))


def _ends(window: int):
    """Ends of chunks among the lines with a word: a cut lies before the last line of a window whose hash says so, and after the last line of all."""

    def rolled(j):
        h = F.element_at("_x", j + 2 - window)
        for k in range(1, window):
            h = (h * BASE + F.element_at("_x", j + 2 - window + k)) % MODULUS
        return h

    cut = lambda j: F.when(j == F.size("_x"), F.lit(True)).when(j + 2 - window < 1, F.lit(True)).otherwise(rolled(j) % UNCUT != 0)
    return F.when(F.size("_x") > 0, F.filter(F.sequence(F.lit(1), F.size("_x")), cut)).otherwise(F.array().cast("array<int>"))


def line_ranges(docs: DataFrame, window: int = 2) -> DataFrame:
    """``docs`` with ``_r``: array of structs (a, b, g), line a to line b and their digest.

    Lines are numbered from 1. Lines without a word count for nothing: they part no run and are in no digest.
    """
    lines = F.transform(F.split(text_of(), "\n", -1), lambda x, i: F.struct((i + 1).alias("i"), F.when(x.rlike(WORD_CHAR), F.md5(x)).alias("h")))
    d = _once(docs, _w=F.filter(lines, lambda t: t["h"].isNotNull()))
    d = _once(d, _x=F.transform("_w", lambda t: F.conv(F.substring(t["h"], 1, 8), 16, 10).cast("long")))
    d = _once(d, _e=_ends(window))
    n = F.size("_w")

    def around(e, k):
        s = F.when(k == 0, F.lit(1)).otherwise(F.element_at("_e", F.greatest(k, F.lit(1))) + 1)
        pair = lambda a, b, ok: F.when(ok, a.cast("long") * F.lit(1 << 32) + b)
        return F.array(pair(s, e, e > s), pair(s, e + 1, e < n), pair(s - 1, e, s > 1))

    # Both ends in one number: equal numbers are found by hashing, equal structs only by trying all.
    d = _once(d, _p=F.array_distinct(F.filter(F.flatten(F.transform("_e", around)), lambda p: p.isNotNull())))
    d = _once(d, _p=F.transform("_p", lambda p: F.struct(F.shiftright(p, 32).cast("int").alias("s"), p.bitwiseAND(F.lit((1 << 32) - 1)).cast("int").alias("e"))))
    at = lambda j: F.element_at("_w", j)["i"]
    digest = lambda p: F.md5(F.array_join(F.transform(F.slice("_w", p["s"], p["e"] - p["s"] + 1), lambda t: t["h"]), ""))
    return _once(d, _r=F.transform("_p", lambda p: F.struct(at(p["s"]).alias("a"), at(p["e"]).alias("b"), F.unhex(digest(p)).alias("g")))).drop("_w", "_x", "_e", "_p")


def _keyed(docs: DataFrame) -> DataFrame:
    return docs.withColumn("_d", F.coalesce("doc_id", F.lit(MAX_LONG))).withColumn("_v", F.xxhash64(text_of()))


def repeated_ranges(docs: DataFrame, window: int = 2) -> DataFrame:
    """(_d, _v, _c, _m): for each text that holds ranges which also lie elsewhere, an array of structs (a, b, g, first), and how many rows are this text of this id. ``first``: this is the earliest place.

    Places are ordered by doc_id (null last), hash of the text, line. Sums come before shuffles. A digest with a large share of all places never meets in one task.
    """
    ranges = durable(line_ranges(_keyed(docs.select("doc_id", "text")), window).select("_d", "_v", F.explode("_r").alias("r")).select("_d", "_v", "r.a", "r.b", "r.g"))
    many = durable(ranges.groupBy("g").agg(F.count("*").alias("n"), F.min(F.struct("_d", "_v", "a")).alias("at")).where("n > 1"))
    total = ranges.count()
    hot = F.col("n") * HOT > total
    some, few = F.broadcast(many.where(hot).select("g", "at")), many.where(~hot).select("g", "at")
    most = ranges.join(F.broadcast(many.where(hot).select("g")), "g", "left_anti").join(few, "g")
    met = most.unionByName(ranges.join(some, "g"))
    here = F.struct("_d", "_v", "a") == F.col("at")
    # Equal rows bring equal sets, so places over distinct places is the number of rows.
    out = durable(met.groupBy("_d", "_v").agg(F.collect_set(F.struct("a", "b", "g", here.alias("first"))).alias("_c"), F.count("*").alias("_m")).withColumn("_m", F.col("_m") / F.size("_c")))
    discard(ranges, many)
    return out


def _digests_of_two(joined: DataFrame) -> DataFrame:
    """Digests that stand for different bytes. The lines of repeated ranges are compared; copies add up before they move."""
    lines = lambda c: F.filter(F.slice("_l", c["a"], c["b"] - c["a"] + 1), lambda x: x.rlike(WORD_CHAR))
    split = _once(joined.where("_c IS NOT NULL").select("_c", text_of().alias("text")), _l=F.split("text", "\n", -1))
    # Cut out before the rows part: a row for each range must not carry the whole text.
    cut = split.select(F.transform("_c", lambda c: F.struct(c["g"].alias("g"), F.array_join(lines(c), "\n").alias("s"))).alias("_s"))
    found = cut.select(F.explode("_s").alias("s")).select("s.g", "s.s")
    return found.groupBy("g", "s").agg(F.count("*").alias("n")).groupBy("g").agg(F.count("*").alias("n")).where("n > 1").select("g")


def drop_repeated_runs(docs: DataFrame, window: int = 2, counts: bool = True) -> DataFrame:
    """``docs`` with repeated runs of lines removed from ``text``; with ``counts`` also n_removed (lines) and n_runs (unbroken runs of them).

    The earliest place keeps its run: smallest doc_id (null last), then hash of the text, then line. Of rows with equal doc_id and text one is the first (by its other columns)
    and the others lose every run. A single line that repeats between other neighbours stays, and so do lines without a word outside of runs. Two digests that agree for different bytes are
    left alone. Null text stays null; a text of which nothing is left becomes empty. An empty table gives an empty result.
    """
    keyed = _keyed(set_aside(docs, "doc_id", "text"))
    lists = repeated_ranges(docs, window)
    joined = durable(keyed.join(lists, ["_d", "_v"], "left"))
    false = durable(_digests_of_two(joined))
    if not false.isEmpty():
        flat = lists.select("_d", "_v", "_m", F.explode("_c").alias("c")).withColumn("g", F.col("c.g")).join(false, "g", "left_anti")
        joined = keyed.join(flat.groupBy("_d", "_v", "_m").agg(F.collect_set("c").alias("_c")), ["_d", "_v"], "left")
    alone = F.coalesce(F.col("_m"), F.lit(1.0)) < 1.5
    twice = joined.where(~alone).withColumn("_n", F.row_number().over(Window.partitionBy("_d", "_v").orderBy(F.to_json(F.struct("_rest")))))
    out = joined.where(alone).withColumn("_n", F.lit(1)).unionByName(twice)
    spans = F.transform(F.filter("_c", lambda c: ~c["first"] | (F.col("_n") > 1)), lambda c: F.sequence(c["a"], c["b"]))
    out = _once(out, _gone=F.array_distinct(F.flatten(F.coalesce(spans, F.array().cast("array<array<int>>")))))
    out = _once(out, _l=F.when(F.size("_gone") > 0, F.split(text_of(), "\n", -1)))
    out = _once(out, _at=F.when(F.size("_gone") > 0, F.array_except(F.sequence(F.lit(1), F.size("_l")), "_gone")))
    text = F.when(F.size("_gone") > 0, F.array_join(F.transform("_at", lambda i: F.element_at("_l", i)), "\n")).otherwise(F.col("text"))
    out = out.withColumn("_kept", text).withColumn("text", F.col("_kept"))
    begins = F.size(F.array_except("_gone", F.transform("_gone", lambda i: i + 1)))
    return out.select(*brought_back(docs, "doc_id", "text"), *([F.size("_gone").alias("n_removed"), begins.alias("n_runs")] if counts else []))


#: DuckDB: doc_id must be unique for the SQL to agree on which place is the first.
OP3_SQL = r"""
WITH l AS (SELECT doc_id, string_split(coalesce(text, ''), chr(10)) AS ls FROM documents),
w AS (SELECT doc_id, ls, list_filter(range(1, len(ls) + 1), lambda i: regexp_matches(ls[i], '[^\x20\x09-\x0D]')) AS ws FROM l),
h AS (SELECT *, list_transform(ws, lambda i: md5(ls[i])) AS hs FROM w),
x AS (SELECT *, list_transform(hs, lambda y: ('0x' || substr(y, 1, 8))::BIGINT) AS xs FROM h),
e AS (SELECT *, list_filter(range(1, len(xs) + 1), lambda j: j = len(xs) OR ((xs[j] * 1000003 + xs[j + 1]) % 2147483647) % 8 <> 0) AS es FROM x),
c AS (SELECT doc_id, ws, hs, unnest(list_transform(range(1, len(es) + 1), lambda k: {'s': coalesce(es[k - 1], 0) + 1, 'e': es[k]})) AS c FROM e),
p AS (SELECT DISTINCT doc_id, ws, hs, s, e FROM (SELECT doc_id, ws, hs, c.s AS s, c.e AS e FROM c UNION ALL SELECT doc_id, ws, hs, c.s, c.e + 1 FROM c UNION ALL SELECT doc_id, ws, hs, c.s - 1, c.e FROM c) WHERE s >= 1 AND e <= len(ws) AND e > s),
r AS (SELECT doc_id, ws[s] AS a, ws[e] AS b, array_to_string(hs[s:e], '') AS g FROM p),
o AS (SELECT *, row_number() OVER (PARTITION BY g ORDER BY doc_id, a) AS rn FROM r),
t AS (SELECT doc_id, list(DISTINCT i) AS gone FROM (SELECT doc_id, unnest(range(a, b + 1)) AS i FROM o WHERE rn > 1) GROUP BY doc_id)
SELECT e.doc_id, coalesce(len(gone), 0)::INT AS n_removed, coalesce(len(list_filter(gone, lambda i: NOT list_contains(gone, i - 1))), 0)::INT AS n_runs,
       sha256(array_to_string(list_transform(list_filter(range(1, len(ls) + 1), lambda i: gone IS NULL OR NOT list_contains(gone, i)), lambda i: ls[i]), chr(10))) AS kept_sha256
FROM e LEFT JOIN t ON e.doc_id = t.doc_id
"""
