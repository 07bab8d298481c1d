"""Rank join over exactly scored entities, depths, and the two-phase method built on them."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.scoring import Scoring
from ..model import Corpus, Query, local, query_terms
from ..operators.bounds import KEY, Index, Lists, entity_bounds, random_access, sequential_access
from ..operators.index import impact_histogram
from ..storage import durable
from .exact import best, entity_scores, packages
from .loop import Options, Outcome, expand, members, top_entities


def ranked(scores: DataFrame) -> DataFrame:
    w = Window.partitionBy("query_id", "etype").orderBy(F.desc("score"), "entity_id")
    return scores.withColumn("rnk", F.row_number().over(w))


def rank_join(corpus: Corpus, rank: DataFrame, queries: list[Query], scoring: Scoring, rule: str = "next", start: int | None = None) -> tuple[DataFrame, dict[int, bool], int]:
    """(answers, certified by query, prefix read). Prefixes of the ranked lists double until no unseen package can come before the k-th.

    A package is met through any member inside its prefix, if all its members have scores. Only scores at a few ranks reach the driver.
    """
    b = start or max(4, 2 * max(q.k for q in queries))
    longest = rank.agg(F.max("rnk")).first()[0] or 0
    while True:
        prefix = rank.where(F.col("rnk") <= b)
        met = None
        for t, k in zip(corpus.types, corpus.keys, strict=True):
            x = corpus.associations.join(prefix.where(F.col("etype") == t).select(F.col("entity_id").alias(k)).distinct(), k, "left_semi")
            met = x if met is None else met.unionByName(x)
        pk = packages(Corpus(corpus.types, corpus.postings, corpus.mentions, met.distinct()), rank.select(*KEY, "score"), queries, scoring)
        answers = durable(best(pk, corpus.keys, queries))
        found = {r["query_id"]: (r["n"], r["s"]) for r in answers.groupBy("query_id").agg(F.count("*").alias("n"), F.min("score").alias("s")).collect()}
        marks: dict[tuple[int, str], dict[int, int]] = {}
        for r in rank.where(F.col("rnk").isin(1, b, b + 1)).collect():
            marks.setdefault((r["query_id"], r["etype"]), {})[r["rnk"]] = r["score"]
        sure = {}
        for q in queries:
            m = [marks.get((q.query_id, t), {}) for t in corpus.types]
            edge = [x.get(b if rule == "last" else b + 1, 0 if b >= longest or x.get(b + 1) is None else 0) for x in m]
            bound = max(scoring.package.value([edge[j] if j == i else m[j].get(1, 0) for j in range(len(m))]) for i in range(len(m)))
            n, s = found.get(q.query_id, (0, -1))
            sure[q.query_id] = n == q.k and s > bound
        if all(sure.values()) or b >= longest:
            return answers, sure, b
        b *= 2


def depths_exact(corpus: Corpus, queries: list[Query], scoring: Scoring, kind: str = "certified") -> DataFrame:
    """query_id, etype, depth. ``membership``: lowest rank of an entity in a top package. ``certified``: entities that could still reach the k-th score with the best partners, which is where a rank join stops."""
    s = durable(ranked(entity_scores(corpus, queries, scoring)))
    top = best(packages(corpus, s, queries, scoring), corpus.keys, queries)
    if kind == "membership":
        out = None
        for t, k in zip(corpus.types, corpus.keys, strict=True):
            x = top.select("query_id", F.col(k).alias("entity_id")).join(s.where(F.col("etype") == t), ["query_id", "entity_id"]).groupBy("query_id", "etype").agg(F.max("rnk").alias("depth"))
            out = x if out is None else out.union(x)
        return out.select("query_id", "etype", F.col("depth").cast("long").alias("depth"))
    floor = top.groupBy("query_id").agg(F.count("*").alias("n"), F.min("score").alias("mk"))
    return _reaching(s, floor, corpus.types, queries, scoring)


def _reaching(s: DataFrame, floor: DataFrame, types: tuple[str, ...], queries: list[Query], scoring: Scoring) -> DataFrame:
    """Entities whose score with the best of all other types is at least the floor; all of them if fewer than k packages exist."""
    ks = local(s.sparkSession, [(q.query_id, q.k) for q in queries], "query_id long, k int")
    tops = s.groupBy("query_id").pivot("etype", list(types)).agg(F.max("score"))
    x = s.join(F.broadcast(tops), "query_id").join(F.broadcast(ks), "query_id").join(F.broadcast(floor), "query_id", "left")
    parts = [F.when(F.col("etype") == t, F.col("score")).otherwise(F.coalesce(F.col(t), F.lit(0))) for t in types]
    need = F.coalesce(F.when(F.col("n") >= F.col("k"), F.col("mk")), F.lit(-1))
    return x.where(scoring.package.of(parts) >= need).groupBy("query_id", "etype").agg(F.count("*").alias("depth"))


def depths_histogram(index: Index, queries: list[Query], scoring: Scoring, width: int = 10) -> DataFrame:
    """Depths from stored score distributions: bin centres stand for impacts, estimated packages give the floor."""
    corpus = index.corpus
    h = impact_histogram(corpus.postings, corpus.mentions, width)
    x = h.join(F.broadcast(query_terms(corpus.spark, queries)), ["term", "etype"])
    centre = F.col("bin") * width + width // 2
    est = F.sum(centre * F.col("n")) if scoring.agg.name in ("sum", "wsum") else F.max(centre) if scoring.agg.name == "max" else F.sum("n")
    t = x.groupBy(*KEY, "term", "pos", "n_terms").agg(est.cast("long").alias("s"))
    e = durable(t.groupBy(*KEY).agg(scoring.combine.agg(F.col("s"), F.col("pos"), F.col("n_terms")).cast("long").alias("score")))
    top = best(packages(corpus, e, queries, scoring), corpus.keys, queries)
    return _reaching(e, top.groupBy("query_id").agg(F.count("*").alias("n"), F.min("score").alias("mk")), corpus.types, queries, scoring)


def depths_sampling(corpus: Corpus, queries: list[Query], scoring: Scoring, digits: str = "0123") -> DataFrame:
    """Depths from a sample of packages (by MD5 digit). Only entities of sampled packages are scored, by looking up their own documents; the k-th score is read off at k times the
    sample's share, and the ranks that reach it are scaled by the share of a type's entities that were scored."""
    from ..sources.orders import thinned

    sample = durable(thinned(corpus.associations, digits))
    asked = None
    for t, k in zip(corpus.types, corpus.keys, strict=True):
        x = sample.select(F.lit(t).alias("etype"), F.col(k).alias("entity_id")).distinct()
        asked = x if asked is None else asked.unionByName(x)
    few = Corpus(corpus.types, corpus.postings, durable(corpus.mentions.join(asked, ["etype", "entity_id"], "left_semi")), sample)
    s = durable(entity_scores(few, queries, scoring))
    small = [Query(q.query_id, max(1, round(q.k * len(digits) / 16)), q.words, q.weights) for q in queries]
    top = best(packages(few, s, small, scoring), corpus.keys, small)
    floor = top.groupBy("query_id").agg((F.count("*") * 1000).alias("n"), F.min("score").alias("mk"))
    count = lambda m, name: m.groupBy("etype").agg(F.countDistinct("entity_id").alias(name))
    scale = count(corpus.mentions, "all_n").join(count(few.mentions, "few_n"), "etype")
    return _reaching(s, floor, corpus.types, queries, scoring).join(F.broadcast(scale), "etype").select("query_id", "etype", F.ceil(F.col("depth") * F.col("all_n") / F.col("few_n")).cast("long").alias("depth"))


def package_score_stats(corpus: Corpus, queries: list[Query], scoring: Scoring) -> DataFrame:
    """query_id, s_1 .., n, next_1: how many packages have each tuple of member scores, and the next lower first score that occurs."""
    s = entity_scores(corpus, queries, scoring)
    x = corpus.associations
    for i, t in enumerate(corpus.types):
        x = x.join(s.where(F.col("etype") == t).select("query_id", F.col("entity_id").alias(f"e_{i + 1}"), F.col("score").alias(f"s_{i + 1}")), ([] if i == 0 else ["query_id"]) + [f"e_{i + 1}"])
    cols = [f"s_{i + 1}" for i in range(len(corpus.types))]
    g = x.groupBy("query_id", *cols).agg(F.count("*").alias("n"))
    lower = g.select("query_id", "s_1").distinct().withColumn("next_1", F.lead("s_1").over(Window.partitionBy("query_id").orderBy(F.desc("s_1"))))
    return g.join(lower, ["query_id", "s_1"])


def two_phase(index: Index, queries: list[Query], depths: str | dict = "certified", options: Options = Options(), on_shortfall: str = "double") -> Outcome:
    """First the best entities of each type, then a rank join. ``depths``: certified, membership, histogram, sampling, or given by type or by (query, type).

    If the rank join is not certain of its answer, depths were too small: they double and the first phase runs again, which the trace shows.
    """
    corpus, sc = index.corpus, options.scoring
    if isinstance(depths, dict):
        d = {(q.query_id, t): depths[(q.query_id, t)] if (q.query_id, t) in depths else depths.get(t, 1) for q in queries for t in q.words}
    else:
        rows = {"histogram": lambda: depths_histogram(index, queries, sc), "sampling": lambda: depths_sampling(corpus, queries, sc)}.get(depths, lambda: depths_exact(corpus, queries, sc, depths))().collect()
        got = {(r["query_id"], r["etype"]): r["depth"] for r in rows}
        d = {(q.query_id, t): max(1, got.get((q.query_id, t), 1)) for q in queries for t in q.words}
    size = {r["etype"]: r["n"] for r in corpus.mentions.groupBy("etype").agg(F.countDistinct("entity_id").alias("n")).collect()}
    trace: list[tuple] = []
    while True:
        first = top_entities(index, queries, d, options)
        trace += first.trace
        answers, sure, _ = rank_join(corpus, first.answers, queries, sc, options.frontier)
        # Entities below the ranked ones are no better than the last; a query is settled if that leaves the bound under its k-th score, or nothing is left below.
        low = {(r["query_id"], r["etype"]): (r["s"], r["n"]) for r in first.answers.groupBy("query_id", "etype").agg(F.min("score").alias("s"), F.count("*").alias("n")).collect()}
        high = {(r["query_id"], r["etype"]): r["s"] for r in first.answers.groupBy("query_id", "etype").agg(F.max("score").alias("s")).collect()}
        kth = {r["query_id"]: (r["n"], r["s"]) for r in answers.groupBy("query_id").agg(F.count("*").alias("n"), F.min("score").alias("s")).collect()}
        short = []
        for q in queries:
            n, s = kth.get(q.query_id, (0, -1))
            for i, t in enumerate(corpus.types):
                ls, ln = low.get((q.query_id, t), (0, 0))
                if ln < d[(q.query_id, t)] or d[(q.query_id, t)] >= size.get(t, 0):
                    continue  # every matching entity is ranked
                edge = sc.package.value([ls if j == i else high.get((q.query_id, u), 0) for j, u in enumerate(corpus.types)])
                if n < q.k or (s <= edge if depths != "certified" else s < edge):
                    short.append((q.query_id, t))
        if not short or on_shortfall != "double":
            return Outcome(answers, trace)
        for key in short:
            d[key] = min(size.get(key[1], 1), 2 * d[key])


def random_access_topk(index: Index, queries: list[Query], options: Options = Options()) -> tuple[DataFrame, int]:
    """(answers, documents fetched). Each newly met entity and its partners are scored at once by looking up all their documents; stops by the tight bound."""
    sc, corpus = options.scoring, index.corpus
    lists = Lists(index, queries, options.frontier)
    cand, fetched, cursor = None, 0, -1
    scores = None
    everyone = lists.table(-1)
    while cursor < lists.last_band:
        cursor += 1
        new = sequential_access(index, everyone, cursor, cursor, sc).select(*KEY).distinct()
        cand = durable(expand(index, new, cand))
        rows, n = random_access(index, everyone, members(cand, corpus.types), sc)
        fetched += n
        b = entity_bounds(index, durable(rows), lists.table(1 << 30), sc).where("proven").select(*KEY, F.col("lb").alias("score"))
        scores = durable(b)
        answers = durable(best(packages(Corpus(corpus.types, corpus.postings, corpus.mentions, cand.select(*corpus.keys).distinct()), scores, queries, sc), corpus.keys, queries))
        kth = {r["query_id"]: (r["n"], r["s"]) for r in answers.groupBy("query_id").agg(F.count("*").alias("n"), F.min("score").alias("s")).collect()}
        if all(kth.get(q.query_id, (0, 0))[0] == q.k and kth[q.query_id][1] > lists.tight(q, cursor, sc) for q in queries):
            break
    return answers, fetched

