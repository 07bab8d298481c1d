"""Joint bounding for packages that are all pairs of one group, which may be far too many to list: bounds stand for pairs until a floor is known."""

from __future__ import annotations

import time
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import Query
from ..operators.bounds import KEY, Index, Lists, entity_bounds, heavy_rows, merge_seen, restricted_access, sequential_access
from ..storage import durable
from .exact import FIRST_LOOK, best
from .loop import Options, Outcome


def grouped_topk(index: Index, groups: DataFrame, query: Query, kept: dict[str, Column], options: Options = Options()) -> Outcome:
    """For each condition of ``kept`` (columns over e_1 and e_2) the k best pairs that fulfil it: condition, rank, e_1, e_2, score. ``groups``: etype, entity_id, grp; the packages are all pairs
    of a group.

    Each round reads a band of every list. The best entities so far, paired, give each condition a floor; an entity stays while its bound and the best bound on the other side of its
    group, seen or not, reach the least floor. Once no entity unseen can, the rest of the lists is read for those left alone. Their pairs that reach the floor are formed last. Without k
    pairs for a condition there is no floor, and nothing is dropped.
    """
    sc, types, keys = options.scoring, index.corpus.types, index.corpus.keys
    lists = Lists(index, [query], options.frontier)
    seen = durable(heavy_rows(index, lists.table(-1), sc))
    floors: dict[str, int] = {}
    dead: DataFrame | None = None
    trace: list[tuple] = []
    cursor, rnd, last, settled = -1, 0, lists.last_band, False
    while True:
        t0, rnd, low = time.time(), rnd + 1, cursor + 1
        cursor = last if settled and options.terminal else min(last, low)
        table = lists.table(cursor)
        if low <= cursor:
            live = seen.select(*KEY).distinct()
            more = restricted_access(index, table, low, cursor, sc, live, lists.terms) if settled else sequential_access(index, table, low, cursor, sc, dead, lists.terms)
            seen = durable(merge_seen(seen, more, sc))
        bounds = durable(entity_bounds(index, seen, table, sc, options.remaining).join(groups, ["etype", "entity_id"]))
        looked, wide = 0, FIRST_LOOK
        while True:
            n, got = look(bounds, types, keys, kept, query.k, sc, wide)
            looked += n
            floors = {c: max(got.get(c, -1), floors.get(c, -1)) for c in kept}
            # Once nothing is left to read, floors are looked for among ever more pairs before all are formed.
            wide *= 8
            if cursor < last or min(floors.values()) >= 0 or wide >= bounds.count():
                break
        floor = min(floors.values())
        mu = {t: lists.max_unseen(query, t, cursor, sc) for t in types}
        sides = []
        for i, t in enumerate(types):
            other = types[1 - i]
            most = bounds.where(F.col("etype") == other).groupBy("grp").agg(F.max("ub").alias("_o"))
            reach = F.greatest(F.coalesce("_o", F.lit(0)), F.lit(mu[other]))
            x = bounds.where(F.col("etype") == t).join(F.broadcast(most), "grp", "left")
            sides.append(x.where(sc.package.of([F.col("ub"), reach] if i == 0 else [reach, F.col("ub")]) >= floor).drop("_o"))
        bounds = durable(sides[0].unionByName(sides[1]))
        state = {r["etype"]: r for r in bounds.groupBy("etype").agg(F.count("*").alias("n"), F.max("ub").alias("u"), F.sum(F.col("ub") - F.col("lb")).alias("gap")).collect()}
        limit = lists.loose(query, cursor, sc, {t: r["u"] for t, r in state.items()})
        trace.append((query.query_id, rnd, "grouped", "restricted" if settled else "sequential", lists.read(query, low, cursor), lists.total(query), sum(r["n"] for r in state.values()), looked, floor, limit, time.time() - t0))
        settled = settled or floor > limit
        if cursor >= last or settled and not any(r["gap"] for r in state.values()):
            break
        gone = seen.select(*KEY).distinct().join(bounds, KEY, "left_anti")
        dead = durable(gone if dead is None else dead.unionByName(gone))
        seen = durable(seen.join(bounds, KEY, "left_semi"))
    pk = durable(paired(bounds, types, keys, kept, sc).where(F.col("score") >= floor).withColumn("query_id", F.lit(query.query_id).cast("long")))
    answers = [best(pk.where(cond), keys, [query]).select(F.lit(name).alias("condition"), "rank", *keys, "score") for name, cond in kept.items()]
    return Outcome(reduce(DataFrame.unionByName, answers), trace, pk, bounds)


def paired(bounds: DataFrame, types: tuple[str, ...], keys: list[str], kept: dict[str, Column], scoring, wide: int | None = None) -> DataFrame:
    """Pairs of a group whose members are proven and that fulfil a condition, scored by their lower bounds; with ``wide``, of so many best entities a side."""
    sides = []
    for i, (t, k) in enumerate(zip(types, keys, strict=True)):
        x = bounds.where((F.col("etype") == t) & F.col("proven"))
        x = x if wide is None else x.orderBy(F.desc("lb"), "entity_id").limit(wide)
        sides.append(x.select("grp", F.col("entity_id").alias(k), F.col("lb").alias(f"_s{i}")))
    score = scoring.package.of([F.col("_s0"), F.col("_s1")]).cast("long")
    return sides[0].join(sides[1], "grp").select(*keys, score.alias("score")).where(reduce(lambda a, b: a | b, kept.values()))


def look(bounds: DataFrame, types: tuple[str, ...], keys: list[str], kept: dict[str, Column], k: int, scoring, wide: int) -> tuple[int, dict[str, int]]:
    """How many pairs that fulfil a condition the best ``wide`` entities of each side make, and the k-th best proven bound of each condition that k of them fulfil."""
    first = durable(paired(bounds, types, keys, kept, scoring, wide))
    tops = reduce(DataFrame.unionByName, [first.where(c).orderBy(F.desc("score")).limit(k).select(F.lit(n).alias("c"), "score") for n, c in kept.items()])
    return first.count(), {r["c"]: r["m"] for r in tops.groupBy("c").agg(F.count("*").alias("n"), F.min("score").alias("m")).where(F.col("n") == k).collect()}
