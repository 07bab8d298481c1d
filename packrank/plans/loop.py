"""The loop common to both early-stopping methods: read a slice, look up entities, update state and bounds, prune, decide.

State is written each round; what reaches the driver is a row for each query. Bands grow, so rounds are few, and once all needed entities are known one
restricted pass over the rest of the lists replaces many small ones.
"""

from __future__ import annotations

import time
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.scoring import Scoring
from ..model import Query, local
from ..operators.bounds import KEY, Index, Lists, entity_bounds, heavy_rows, merge_seen, package_bounds, restricted_access, sequential_access
from ..storage import durable

TRACE = "query_id long, round int, method string, phase string, postings_read long, lists_total long, entities long, packages long, min_k long, unseen_bound long, seconds double"


@dataclass
class Options:
    """``release``: drop entities that no live package needs. ``bound``: tight, or loose as in a rank join. ``ties``: deterministic (strict tests, ids decide) or any.
    ``finish``: exact_scores or certain_set. ``schedule``: even reads one band of every list a round; informed (one query at a time) spends as many bands where frontiers fall most for the entities that wait."""

    scoring: Scoring = field(default_factory=Scoring)
    frontier: str = "next"
    release: bool = True
    bound: str = "tight"
    ties: str = "deterministic"
    finish: str = "exact_scores"
    remaining: str = "rest"
    terminal: bool = True
    max_rounds: int = 1000
    schedule: str = "even"


@dataclass
class Outcome:
    answers: DataFrame
    trace: list[tuple]
    candidates: DataFrame | None = None
    bounds: DataFrame | None = None
    #: Seconds spent on choosing what to read next.
    planning: float = 0.0

    def trace_frame(self, spark) -> DataFrame:
        return spark.createDataFrame(self.trace, TRACE)


def unseen_table(lists: Lists, read_to: int, scoring: Scoring) -> DataFrame:
    rows = [(q.query_id, t, lists.max_unseen(q, t, read_to, scoring)) for q in lists.queries for t in q.words]
    return local(lists.index.spark, rows, "query_id long, etype string, mu long")


def expand(index: Index, fresh: DataFrame, known: DataFrame | None) -> DataFrame:
    """Packages of the entities in ``fresh``, with those known already."""
    a, keys = index.corpus.associations, index.corpus.keys
    out = known
    for t, k in zip(index.corpus.types, keys, strict=True):
        mine = fresh.where(F.col("etype") == t).select("query_id", F.col("entity_id").alias(k)).distinct()
        x = a.join(mine, k).select("query_id", *keys)
        out = x if out is None else out.unionByName(x)
    return out.dropDuplicates(["query_id", *keys])


def members(cand: DataFrame, types: tuple[str, ...]) -> DataFrame:
    """(query_id, etype, entity_id) that some package holds: a reference count above 0."""
    rows = F.array(*(F.struct(F.lit(t).alias("etype"), F.col(f"e_{i + 1}").alias("entity_id")) for i, t in enumerate(types)))
    return cand.select("query_id", F.explode_outer(rows).alias("m")).select("query_id", "m.etype", "m.entity_id").distinct()


def joint_topk(index: Index, queries: list[Query], options: Options = Options(), method: str = "joint") -> Outcome:
    """Packages are bounded while lists are read; bounds of packages prune entities in turn. No depth estimate is needed."""
    sc, corpus = options.scoring, index.corpus
    keys, spark = corpus.keys, index.spark
    lists = Lists(index, queries, options.frontier)
    ks = local(spark, [(q.query_id, q.k) for q in queries], "query_id long, k int")
    seen = durable(heavy_rows(index, lists.table(-1), sc))
    cand = expand(index, seen, None) if index.top is not None else local(spark, [], "query_id long, " + ", ".join(f"{k} long" for k in keys))
    dead: DataFrame | None = None
    restricted: set[int] = set()
    trace, floor, planning = [], {q.query_id: -1 for q in queries}, 0.0
    everyone = {q.query_id for q in queries}
    if options.schedule == "informed" and len(queries) > 1:
        raise ValueError("an informed schedule serves one query")
    last, rnd = lists.last_band, 0
    cursor = dict.fromkeys(lists.terms, -1)
    waiting = dict.fromkeys(lists.terms, 1)
    bounds = None
    scored = None
    while rnd == 0 or min(cursor.values()) < last:
        t0, rnd = time.time(), rnd + 1
        low = {w: c + 1 for w, c in cursor.items()}
        plan = dict.fromkeys(cursor, 1)
        if options.schedule == "informed":
            plan = informed_order(lists, queries[0], waiting, cursor, len(cursor))
            plan = plan if any(plan.values()) else dict.fromkeys(cursor, 1)
        planned = time.time() - t0
        end = options.terminal and restricted == everyone or rnd >= options.max_rounds
        cursor = {w: last if end else min(last, c + plan.get(w, 0)) for w, c in cursor.items()}
        table = lists.table(cursor)
        free = everyone - restricted
        more, fresh = None, None
        if any(low[w] <= cursor[w] for w in cursor):
            if free:
                more = sequential_access(index, lists.table(cursor, free), low, cursor, sc, dead, lists.terms)
            if restricted:
                live = seen.select(*KEY).union(members(cand, corpus.types).select(*KEY)).distinct().where(F.col("query_id").isin(sorted(restricted)))
                if dead is not None:
                    live = live.join(dead, KEY, "left_anti")
                x = restricted_access(index, lists.table(cursor, restricted), low, cursor, sc, live, lists.terms)
                more = x if more is None else more.unionByName(x)
        if more is not None:
            more = durable(more)
            # Packages of an entity are looked up when it is first met; those pruned since never come back.
            fresh = more.select(*KEY).distinct().join(seen.select(*KEY).distinct(), KEY, "left_anti")
            fresh = fresh.where(~F.col("query_id").isin(sorted(restricted))) if restricted else fresh
            cand = expand(index, fresh, cand.select("query_id", *keys))
            seen = durable(merge_seen(seen, more, sc))
        bounds = entity_bounds(index, seen, table, sc, options.remaining)
        scored = durable(package_bounds(cand, bounds, unseen_table(lists, cursor, sc), corpus.types, sc))
        # One job gives each query's k-th proven lower bound and what is left above it.
        per = Window.partitionBy("query_id")
        x = scored.withColumn("r", F.row_number().over(per.orderBy(F.col("valid_now").desc(), F.desc("lb"), *keys))).join(F.broadcast(ks), "query_id")
        x = x.withColumn("mk", F.coalesce(F.max(F.when((F.col("r") == F.col("k")) & F.col("valid_now"), F.col("lb"))).over(per), F.lit(-1))).where("ub >= mk")
        stats = {r["query_id"]: r for r in x.groupBy("query_id").agg(F.first("mk").alias("mk"), F.count("*").alias("n"), F.max(F.when(F.col("r") > F.col("k"), F.col("ub"))).alias("rest"), F.max(F.when(F.col("r") <= F.col("k"), F.col("ub") - F.col("lb"))).alias("gap"), F.countDistinct(keys[0]).alias("e")).collect()}
        floor |= {i: r["mk"] for i, r in stats.items()}
        ents = {i: r["e"] for i, r in stats.items()}
        mk = local(spark, list(floor.items()), "query_id long, min_k long")
        cand = scored.join(F.broadcast(mk), "query_id").where(F.col("ub") >= F.col("min_k")).drop("min_k")
        if options.release:
            keep = members(cand, corpus.types)
            gone = seen.select(*KEY).distinct().join(keep, KEY, "left_anti")
            dead = durable(gone if dead is None else dead.unionByName(gone))
            seen = durable(seen.join(keep, KEY, "left_semi"))
            if options.schedule == "informed":
                held = {r["etype"]: r["n"] for r in seen.groupBy("etype").agg(F.countDistinct("entity_id").alias("n")).collect()}
                waiting = {w: sum(held.get(t, 0) for t, ws in queries[0].words.items() if w in ws) for w in cursor}
        best: dict[int, dict[str, int]] = {}
        if options.bound == "loose":
            for r in bounds.groupBy("query_id", "etype").agg(F.max("ub").alias("u")).collect():
                best.setdefault(r["query_id"], {})[r["etype"]] = r["u"]
        sec = time.time() - t0
        planning += planned
        done = 0
        for q in queries:
            i = q.query_id
            limit = lists.tight(q, cursor, sc) if options.bound == "tight" else lists.loose(q, cursor, sc, best.get(i, {}))
            beyond = lambda a, b: a > b if options.ties == "deterministic" else a >= b
            phase = "restricted" if i in restricted else "sequential"
            if floor[i] >= 0 and (beyond(floor[i], limit) or (limit == 0 and min(cursor.values()) >= last)):
                restricted.add(i)
            s = stats.get(i)
            certain = i in restricted and s is not None and (s["rest"] is None or beyond(floor[i], s["rest"]))
            if certain and (options.finish == "certain_set" or s["gap"] == 0):
                done += 1
            trace.append((i, rnd, method, phase, lists.read(q, low, cursor), lists.total(q), int(ents.get(i, 0)), int(s["n"]) if s else 0, int(floor[i]), int(limit), sec))
        if done == len(queries):
            break
    w = Window.partitionBy("query_id").orderBy(F.desc("lb"), *keys)
    top = cand.where("valid_now").withColumn("rank", F.row_number().over(w)).join(F.broadcast(ks), "query_id").where("rank <= k").select("query_id", "rank", *keys, F.col("lb").alias("score"))
    return Outcome(top, trace, scored, bounds, planning)


def informed_order(lists: Lists, query: Query, waiting: dict[str, int], cursors: dict[str, int], budget: int) -> dict[str, int]:
    """Bands to read from each list in the next period: a small knapsack that maximises the expected fall of frontiers times the entities that wait on the list."""
    terms = sorted({w for ws in query.words.values() for w in ws})
    gain = {w: [0] + [waiting.get(w, 0) * (lists.frontier(w, cursors[w]) - lists.frontier(w, cursors[w] + n)) for n in range(1, budget + 1)] for w in terms}
    best_of: dict[int, tuple[int, dict[str, int]]] = {0: (0, {})}
    for w in terms:
        step: dict[int, tuple[int, dict[str, int]]] = {}
        for used, (value, plan) in best_of.items():
            for n in range(budget - used + 1):
                v = value + gain[w][n]
                if used + n not in step or v > step[used + n][0]:
                    step[used + n] = (v, plan | {w: n})
        best_of = step
    return max(best_of.items(), key=lambda x: (x[1][0], -x[0]))[1][1]


def top_entities(index: Index, queries: list[Query], depths: dict[tuple[int, str], int], options: Options = Options(), method: str = "two_phase") -> Outcome:
    """For each query and type its ``depths`` best entities with exact scores: query_id, etype, entity_id, score, rnk. Types do not look at one another."""
    sc, spark = options.scoring, index.spark
    lists = Lists(index, queries, options.frontier)
    want = local(spark, [(q.query_id, t, int(depths[(q.query_id, t)])) for q in queries for t in q.words], "query_id long, etype string, d int")
    seen = durable(heavy_rows(index, lists.table(-1), sc))
    pairs = {(q.query_id, t) for q in queries for t in q.words}
    settled: set[tuple[int, str]] = set()
    dead: DataFrame | None = None
    trace = []
    last, cursor, rnd = lists.last_band, -1, 0
    bounds = None
    while rnd == 0 or cursor < last:
        t0, rnd, low = time.time(), rnd + 1, cursor + 1
        final = settled == pairs
        cursor = min(last, cursor + 1)
        table = lists.table(cursor)
        if low <= cursor:
            access = restricted_access(index, table, low, cursor, sc, seen.select(*KEY).distinct(), lists.terms) if final else sequential_access(index, table, low, cursor, sc, dead, lists.terms)
            seen = merge_seen(seen, access, sc)
        seen = durable(seen)
        bounds = durable(entity_bounds(index, seen, table, sc, options.remaining))
        w = Window.partitionBy("query_id", "etype").orderBy(F.desc("lb"), "entity_id")
        low_k = bounds.where("proven").withColumn("r", F.row_number().over(w)).join(F.broadcast(want), ["query_id", "etype"]).where("r <= d").groupBy("query_id", "etype").agg(F.when(F.count("*") == F.first("d"), F.min("lb")).otherwise(F.lit(-1)).alias("mk"))
        floors = {(r["query_id"], r["etype"]): r["mk"] for r in low_k.collect()}
        mk = local(spark, [(i, t, floors.get((i, t), -1)) for i, t in sorted(pairs)], "query_id long, etype string, mk long")
        alive = bounds.join(F.broadcast(mk), ["query_id", "etype"]).where(F.col("ub") >= F.col("mk")).select(*KEY, "lb", "ub", "proven")
        gone = seen.select(*KEY).distinct().join(alive, KEY, "left_anti")
        dead = durable(gone if dead is None else dead.unionByName(gone))
        seen = durable(seen.join(alive, KEY, "left_semi"))
        left = {(r["query_id"], r["etype"]): (r["n"], r["gap"]) for r in alive.groupBy("query_id", "etype").agg(F.count("*").alias("n"), F.sum(F.col("ub") - F.col("lb")).alias("gap")).collect()}
        counts = {i: sum(n for (j, _), (n, _) in left.items() if j == i) for i, _ in pairs}
        sec = time.time() - t0
        for q in queries:
            for t in q.words:
                if floors.get((q.query_id, t), -1) > lists.max_unseen(q, t, cursor, sc):
                    settled.add((q.query_id, t))
            trace.append((q.query_id, rnd, method, "restricted" if final else "sequential", lists.read(q, low, cursor), lists.total(q), int(counts.get(q.query_id, 0)), 0, -1, -1, sec))
        bounds = alive
        # The best of each type are known exactly and nobody else can reach them: the rest of the lists need not be read.
        if settled == pairs and all(left.get(p, (0, 0)) == (int(depths[p]), 0) for p in pairs):
            break
    w = Window.partitionBy("query_id", "etype").orderBy(F.desc("lb"), "entity_id")
    ranked = bounds.where("proven").withColumn("rnk", F.row_number().over(w)).join(F.broadcast(want), ["query_id", "etype"]).where("rnk <= d").select(*KEY, F.col("lb").alias("score"), "rnk")
    return Outcome(durable(ranked), trace)
