"""Access to list slices, the table of seen entities and all bounds. Every table carries query_id, so one plan serves a whole workload.

seen: query_id, etype, entity_id, term, num_seen (-1: score known exactly), ag.
lists: query_id, k, etype, pos, term, weight, n_terms, cap, frontier: one row for each keyword of each query.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.scoring import Scoring
from ..model import Corpus, Query, local

SEEN = "query_id long, etype string, entity_id long, term string, num_seen long, ag long"
LISTS = "query_id long, k int, etype string, pos int, term string, weight long, n_terms int, cap long, frontier long"
KEY = ["query_id", "etype", "entity_id"]


@dataclass
class Index:
    """A banded corpus with its statistics. ``caps``: term, etype, max_card; ``top``: exact heavy entities or None; ``cards``: exact cardinalities or None; ``met``: postings already
    joined with mentions (term, etype, entity_id, band, impact) or None."""

    corpus: Corpus
    postings: DataFrame
    stats: DataFrame
    caps: DataFrame
    top: DataFrame | None = None
    cards: DataFrame | None = None
    met: DataFrame | None = None

    @property
    def spark(self) -> SparkSession:
        return self.postings.sparkSession


@dataclass
class Lists:
    """What the driver knows of a workload's lists: bands, caps, frontiers. Its size is queries times keywords."""

    index: Index
    queries: list[Query]
    rule: str = "next"
    bands: dict[str, list[tuple[int, int, int, int]]] = field(default_factory=dict)
    caps: dict[tuple[str, str], int] = field(default_factory=dict)

    def __post_init__(self):
        if self.rule not in ("next", "last"):
            raise ValueError("frontier rule is 'next' or 'last'")
        terms = sorted({w for q in self.queries for ws in q.words.values() for w in ws})
        for r in self.index.stats.where(F.col("term").isin(terms)).orderBy("term", "band").collect():
            self.bands.setdefault(r["term"], []).append((r["band"], r["n"], r["hi"], r["lo"]))
        for r in self.index.caps.where(F.col("term").isin(terms)).collect():
            self.caps[(r["term"], r["etype"])] = r["max_card"]

    @property
    def terms(self) -> list[str]:
        return sorted({w for q in self.queries for ws in q.words.values() for w in ws})

    @property
    def last_band(self) -> int:
        return max((b[0] for bs in self.bands.values() for b in bs), default=-1)

    def frontier(self, term: str, read_to: int | dict[str, int]) -> int:
        """Best impact a posting beyond the bands read can have; 0 if none is left. ``read_to`` is one cursor for all lists or one by term."""
        read_to = at(read_to, term)
        bs = self.bands.get(term, [])
        after = [b for b in bs if b[0] > read_to]
        if not after:
            return 0
        before = [b for b in bs if b[0] <= read_to]
        return before[-1][3] if self.rule == "last" and before else after[0][2]

    def read(self, query: Query, low: int | dict[str, int], high: int | dict[str, int]) -> int:
        return sum(b[1] for ws in query.words.values() for w in set(ws) for b in self.bands.get(w, []) if at(low, w) <= b[0] <= at(high, w))

    def total(self, query: Query) -> int:
        return self.read(query, 0, self.last_band)

    def table(self, read_to: int, only: set[int] | None = None) -> DataFrame:
        rows = [(*r, self.caps.get((r[4], r[2]), 0), self.frontier(r[4], read_to)) for q in self.queries if only is None or q.query_id in only for r in q.rows()]
        return local(self.index.spark, rows, LISTS)

    def max_unseen(self, query: Query, etype: str, read_to: int, scoring: Scoring) -> int:
        """Best score of an entity of the type that no posting read so far mentions."""
        parts = []
        for i, w in enumerate(dict.fromkeys(query.words[etype])):
            parts.append((i, _repeat(scoring, self.frontier(w, read_to), self.caps.get((w, etype), 0), query.weights.get(w, 1))))
        return _combine(scoring.combine.name, parts)

    def tight(self, query: Query, read_to: int, scoring: Scoring) -> int:
        """Bound of a package all of whose entities are unseen."""
        return scoring.package.value([self.max_unseen(query, t, read_to, scoring) for t in self.index.corpus.types])

    def loose(self, query: Query, read_to: int, scoring: Scoring, best: dict[str, int]) -> int:
        """Bound of the classic rank join: one unseen entity, all others as good as any of their type may be."""
        types = self.index.corpus.types
        mu = {t: self.max_unseen(query, t, read_to, scoring) for t in types}
        top = {t: max(best.get(t, 0), mu[t]) for t in types}
        return max(scoring.package.value([mu[t] if t == u else top[t] for t in types]) for u in types)


def at(cursor: int | dict[str, int], term: str) -> int:
    return cursor.get(term, -1) if isinstance(cursor, dict) else cursor


def _repeat(s: Scoring, x: int, n: int, weight: int) -> int:
    if n <= 0 or x <= 0:
        return 0
    return {"max": x, "count": n, "sum": x * n, "wsum": weight * x * n}[s.agg.name]


def _combine(name: str, parts: list[tuple[int, int]]) -> int:
    vs = [v for _, v in parts]
    if name == "product":
        out = 1
        for v in vs:
            out *= v
        return out
    if name == "wsum":
        return sum(v * (i + 1) for i, v in parts)
    return {"min": min, "sum": sum, "max": max}[name](vs)


def slice_postings(index: Index, lists: DataFrame, low, high, terms: list[str] | None = None) -> DataFrame:
    """Postings of the workload's lists in bands low .. high; terms and bands reach the scan as filters. A list several types or queries use is read once. With ``index.met``, each with
    the entity that is mentioned."""
    source = index.postings if index.met is None else index.met
    if isinstance(high, dict):
        mine = F.lit(False)
        for w in terms or sorted(high):
            if at(low, w) <= at(high, w):
                mine = mine | ((F.col("term") == w) & F.col("band").between(at(low, w), at(high, w)))
        p = source.where(mine)
    else:
        p = source.where((F.col("band") >= low) & (F.col("band") <= high))
    if terms:
        p = p.where(F.col("term").isin(terms))
    return p.join(F.broadcast(lists.select("query_id", "etype", "term", "weight")), "term" if index.met is None else ["term", "etype"])


def sequential_access(index: Index, lists: DataFrame, low, high, scoring: Scoring, dead: DataFrame | None = None, terms: list[str] | None = None) -> DataFrame:
    """What a slice adds: (query_id, etype, entity_id, term, num_seen, ag). Entities pruned before are not met again."""
    x = slice_postings(index, lists, low, high, terms)
    if index.met is None:
        x = x.join(index.corpus.mentions, ["etype", "doc_id"])
    if dead is not None:
        x = x.join(dead, KEY, "left_anti")
    return x.groupBy(*KEY, "term").agg(F.count("*").alias("num_seen"), scoring.agg.agg(F.col("impact"), F.col("weight")).cast("long").alias("ag"))


def restricted_access(index: Index, lists: DataFrame, low, high, scoring: Scoring, live: DataFrame, terms: list[str] | None = None) -> DataFrame:
    """The same, for entities in ``live`` (query_id, etype, entity_id) only: mentions shrink before the join with postings."""
    x = slice_postings(index, lists, low, high, terms)
    x = x.join(index.corpus.mentions.join(live, ["etype", "entity_id"]), ["query_id", "etype", "doc_id"]) if index.met is None else x.join(live, KEY, "left_semi")
    return x.groupBy(*KEY, "term").agg(F.count("*").alias("num_seen"), scoring.agg.agg(F.col("impact"), F.col("weight")).cast("long").alias("ag"))


def random_access(index: Index, lists: DataFrame, entities: DataFrame, scoring: Scoring) -> tuple[DataFrame, int]:
    """(exact rows of seen, documents fetched): every document of the entities is looked up."""
    docs = index.corpus.mentions.join(entities, ["etype", "entity_id"])
    fetched = docs.count()
    return restricted_access(index, lists, 0, 1 << 30, scoring, entities), fetched


def heavy_rows(index: Index, lists: DataFrame, scoring: Scoring) -> DataFrame:
    """Exact rows to start from. ``top.score`` must come from the same aggregate."""
    if index.top is None:
        return local(index.spark, [], SEEN)
    w = F.col("weight") if scoring.agg.name == "wsum" else F.lit(1)
    return index.top.join(F.broadcast(lists.select("query_id", "etype", "term", "weight")), ["term", "etype"]).select(*KEY, "term", F.lit(-1).cast("long").alias("num_seen"), (w * F.col("score")).cast("long").alias("ag"))


def merge_seen(seen: DataFrame, more: DataFrame, scoring: Scoring) -> DataFrame:
    """Exact rows stay as they are; others add up."""
    known = F.col("num_seen") == -1
    x = seen.select(*KEY, "term", "num_seen", "ag").unionByName(more.select(*KEY, "term", "num_seen", "ag"))
    x = x.groupBy(*KEY, "term").agg(F.max(known).alias("all"), F.sum(F.when(~known, F.col("num_seen"))).alias("n"), F.max(F.when(known, F.col("ag"))).alias("exact"), scoring.agg.merge(F.when(~known, F.col("ag"))).alias("part"))
    return x.select(*KEY, "term", F.when(F.col("all"), F.lit(-1)).otherwise(F.col("n")).cast("long").alias("num_seen"), F.when(F.col("all"), F.col("exact")).otherwise(F.col("part")).cast("long").alias("ag"))


def entity_bounds(index: Index, seen: DataFrame, lists: DataFrame, scoring: Scoring, remaining: str = "rest") -> DataFrame:
    """query_id, etype, entity_id, lb, ub, proven for each seen entity. ``remaining='full'`` counts all documents as unread, which is sound but looser."""
    x = seen.select(*KEY).distinct().join(F.broadcast(lists), ["query_id", "etype"]).join(seen, [*KEY, "term"], "left")
    cap = F.col("cap")
    if index.cards is not None:
        x = x.join(index.cards.select("term", "etype", "entity_id", "card"), ["term", "etype", "entity_id"], "left")
        cap = F.coalesce("card", F.lit(0))
    n, ag = F.coalesce("num_seen", F.lit(0)), F.coalesce("ag", F.lit(0))
    left = cap if remaining == "full" else F.greatest(cap - n, F.lit(0))
    further = scoring.agg.repeat(F.col("frontier"), left, F.col("weight"))
    ub = F.when(n == -1, ag).otherwise(scoring.agg.append(ag, further))
    x = x.select(*KEY, "pos", "n_terms", ag.cast("long").alias("l"), ub.cast("long").alias("u"), (n != 0).alias("m"))
    met = F.max("m") if scoring.match == "any" else F.min("m")
    return x.groupBy(*KEY).agg(scoring.combine.agg(F.col("l"), F.col("pos"), F.col("n_terms")).cast("long").alias("lb"), scoring.combine.agg(F.col("u"), F.col("pos"), F.col("n_terms")).cast("long").alias("ub"), met.alias("proven"))


def definitely_above(a_lb, b_ub):
    """Intervals that order two entities for certain."""
    return a_lb > b_ub


def package_bounds(cand: DataFrame, bounds: DataFrame, unseen: DataFrame, types: tuple[str, ...], scoring: Scoring) -> DataFrame:
    """``cand`` with lb, ub, valid_now. A member not seen yet has 0 and the bound of unseen entities (``unseen``: query_id, etype, mu)."""
    x = cand
    lbs, ubs, ok = [], [], F.lit(True)
    for i, t in enumerate(types):
        b = bounds.where(F.col("etype") == t).select("query_id", F.col("entity_id").alias(f"e_{i + 1}"), F.col("lb").alias(f"_l{i}"), F.col("ub").alias(f"_u{i}"), F.col("proven").alias(f"_p{i}"))
        mu = unseen.where(F.col("etype") == t).select("query_id", F.col("mu").alias(f"_m{i}"))
        x = x.join(b, ["query_id", f"e_{i + 1}"], "left").join(F.broadcast(mu), "query_id", "left")
        lbs.append(F.coalesce(f"_l{i}", F.lit(0)))
        ubs.append(F.coalesce(f"_u{i}", f"_m{i}", F.lit(0)))
        ok = ok & F.coalesce(f"_p{i}", F.lit(False))
    keys = [f"e_{i + 1}" for i in range(len(types))]
    return x.select("query_id", *keys, scoring.package.of(lbs).cast("long").alias("lb"), scoring.package.of(ubs).cast("long").alias("ub"), ok.alias("valid_now"))

