"""Full evaluation: all entity scores, all packages, then the best k. Also as SQL text."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.scoring import Scoring
from ..model import Corpus, Query, local, query_terms
from ..operators.bounds import KEY
from ..storage import durable


def term_scores(corpus: Corpus, queries: list[Query], scoring: Scoring) -> DataFrame:
    """etype, entity_id, term, weight, s: aggregates over documents, once for all queries that share a type's term and weight. Postings meet mentions once for all types."""
    asked = query_terms(corpus.spark, queries).select("etype", "term", "weight").distinct()
    terms = sorted({w for q in queries for ws in q.words.values() for w in ws})
    types = sorted({t for q in queries for t in q.words})
    x = corpus.postings.where(F.col("term").isin(terms)).join(corpus.mentions.where(F.col("etype").isin(types)), "doc_id").join(F.broadcast(asked), ["etype", "term"])
    return x.groupBy("etype", "entity_id", "term", "weight").agg(scoring.agg.agg(F.col("impact"), F.col("weight")).cast("long").alias("s"))


def entity_scores(corpus: Corpus, queries: list[Query], scoring: Scoring = Scoring(), order: str = "agg_first") -> DataFrame:
    """query_id, etype, entity_id, score, for entities that match.

    ``agg_first``: documents are aggregated for each term, then terms combined. ``doc_first``: a document's terms are combined, then documents aggregated.
    """
    qt = query_terms(corpus.spark, queries)
    terms = sorted({w for q in queries for ws in q.words.values() for w in ws})
    if order != "doc_first":
        t = term_scores(corpus, queries, scoring).join(F.broadcast(qt), ["etype", "term", "weight"])
        e = t.groupBy(*KEY).agg(scoring.combine.agg(F.col("s"), F.col("pos"), F.col("n_terms")).cast("long").alias("score"), F.count("*").alias("met"), F.max("n_terms").alias("n"))
        return (e.where("met = n") if scoring.match == "all" else e).select(*KEY, "score")
    p = corpus.postings.where(F.col("term").isin(terms)).join(F.broadcast(qt), "term")
    d = p.groupBy("query_id", "etype", "doc_id").agg(scoring.combine.agg(F.col("weight") * F.col("impact") if scoring.agg.name == "wsum" else F.col("impact"), F.col("pos"), F.col("n_terms")).cast("long").alias("impact"))
    x = d.join(corpus.mentions, ["etype", "doc_id"])
    return x.groupBy(*KEY).agg(scoring.agg.agg(F.col("impact"), F.lit(1).cast("long")).cast("long").alias("score"))


def pseudo_document_scores(corpus: Corpus, queries: list[Query], combine: str = "sum") -> DataFrame:
    """All documents of an entity as one: impacts (term counts) are summed for each term, then weighed as 1000 * (1 + ln tf), rounded, then combined."""
    qt = query_terms(corpus.spark, queries)
    x = corpus.postings.join(F.broadcast(qt), "term").join(corpus.mentions, ["etype", "doc_id"])
    t = x.groupBy(*KEY, "term", "pos", "n_terms").agg(F.sum("impact").alias("tf")).withColumn("s", F.round((1 + F.log("tf")) * 1000).cast("long"))
    return t.groupBy(*KEY).agg(Scoring.of(combine=combine).combine.agg(F.col("s"), F.col("pos"), F.col("n_terms")).cast("long").alias("score"))


def packages(corpus: Corpus, scores: DataFrame, queries: list[Query], scoring: Scoring, confidence: str | None = None, preferences: DataFrame | None = None) -> DataFrame:
    """query_id, e_1 .., score of all valid packages.

    ``confidence`` names a column of the associations that multiplies the score. ``preferences``: etype, entity_id, weight (whole, 0 or more) multiply entity scores, 1 where absent.
    """
    if preferences is not None:
        scores = scores.join(preferences, ["etype", "entity_id"], "left").select(*KEY, (F.col("score") * F.coalesce("weight", F.lit(1))).alias("score"))
    x = corpus.associations
    parts = []
    for i, t in enumerate(corpus.types):
        s = scores.where(F.col("etype") == t).select("query_id", F.col("entity_id").alias(f"e_{i + 1}"), F.col("score").alias(f"_s{i}"))
        x = x.join(s, ([] if i == 0 else ["query_id"]) + [f"e_{i + 1}"])
        parts.append(F.col(f"_s{i}"))
    score = scoring.package.of(parts)
    if confidence:
        score = F.round(score * F.col(confidence)).cast("long")
    return x.select("query_id", *corpus.keys, score.cast("long").alias("score"))


def best(pk: DataFrame, keys: list[str], queries: list[Query], score: str = "score") -> DataFrame:
    """The k best of each query, ties by ids: query_id, rank, e_1 .., score."""
    ks = local(pk.sparkSession, [(q.query_id, q.k) for q in queries], "query_id long, k int")
    if len(queries) == 1:
        pk = pk.orderBy(F.desc(score), *keys).limit(queries[0].k)
    w = Window.partitionBy("query_id").orderBy(F.desc(score), *keys)
    # The bound known to the planner drops packages before they are shuffled; each query's own k comes after.
    return pk.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= max(q.k for q in queries)).join(F.broadcast(ks), "query_id").where("rank <= k").select("query_id", "rank", *keys, F.col(score).alias("score"))


def exact_topk(corpus: Corpus, queries: list[Query], scoring: Scoring = Scoring(), **more) -> DataFrame:
    return best(packages(corpus, entity_scores(corpus, queries, scoring), queries, scoring, **more), corpus.keys, queries)


#: Best entities of each side that a first look pairs.
FIRST_LOOK = 1_000


def joined_candidates(left: DataFrame, right: DataFrame, on: str, kept: list[Column], k: int) -> DataFrame:
    """(e_1, e_2, score): of the pairs of ``left`` (e_1, on, s_1) and ``right`` (e_2, on, s_2) equal in ``on``, scored s_1 + s_2, all that may be among the k best that fulfil one of ``kept``.

    The best of each side, paired, give each condition k pairs and so a floor; whatever lies below the least floor is in no answer. A condition with fewer pairs gives no floor, and
    then every pair stays. An entity that does not reach the floor with the other side's best score meets nobody.
    """
    pair = lambda a, b: a.join(b, on).select("e_1", "e_2", (F.col("s_1") + F.col("s_2")).alias("score"))
    first = durable(pair(left.orderBy(F.desc("s_1"), "e_1").limit(FIRST_LOOK), right.orderBy(F.desc("s_2"), "e_2").limit(FIRST_LOOK)))
    floors = []
    for cond in kept:
        got = first.where(cond).where("score IS NOT NULL").orderBy(F.desc("score")).limit(k).agg(F.count("*"), F.min("score")).first()
        floors.append(got[1] if got[0] == k else None)
    if None in floors:
        return pair(left, right)
    top = [left.agg(F.max("s_1")).first()[0], right.agg(F.max("s_2")).first()[0]]
    return pair(left.where(F.col("s_1") + top[1] >= min(floors)), right.where(F.col("s_2") + top[0] >= min(floors))).where(F.col("score") >= min(floors))


def score_sql(queries: list[Query], scoring: Scoring, order: str = "agg_first") -> str:
    """CTEs qt, ts (term scores) and es (entity scores) over CTEs postings and mentions."""
    values = ", ".join("({}, {}, '{}', {}, '{}', {}, {})".format(*r) for q in queries for r in q.rows())
    agg = {"sum": "SUM(impact)", "max": "MAX(impact)", "wsum": "SUM(weight * impact)", "count": "COUNT(impact)"}[scoring.agg.name]
    comb = lambda v: {"min": f"CASE WHEN COUNT(*) = MAX(n_terms) THEN MIN({v}) ELSE 0 END", "sum": f"SUM({v})", "max": f"MAX({v})", "wsum": f"SUM({v} * (pos + 1))", "product": f"CASE WHEN COUNT(*) = MAX(n_terms) THEN PRODUCT({v}) ELSE 0 END"}[scoring.combine.name]
    qt = f"qt(query_id, k, etype, pos, term, weight, n_terms) AS (VALUES {values})"
    if order == "doc_first":
        return f"{qt}, dd AS (SELECT query_id, etype, doc_id, CAST({comb('impact')} AS BIGINT) AS impact FROM postings JOIN qt USING (term) GROUP BY query_id, etype, doc_id), es AS (SELECT query_id, etype, entity_id, CAST({agg} AS BIGINT) AS score FROM dd JOIN mentions USING (etype, doc_id) GROUP BY query_id, etype, entity_id)"
    having = " HAVING COUNT(*) = MAX(n_terms)" if scoring.match == "all" else ""
    return (
        f"{qt}, ts AS (SELECT query_id, etype, entity_id, term, pos, n_terms, CAST({agg} AS BIGINT) AS s FROM postings JOIN qt USING (term) JOIN mentions USING (etype, doc_id) GROUP BY query_id, etype, entity_id, term, pos, n_terms), "
        f"es AS (SELECT query_id, etype, entity_id, CAST({comb('s')} AS BIGINT) AS score FROM ts GROUP BY query_id, etype, entity_id{having})"
    )


def topk_sql(queries: list[Query], types: tuple[str, ...], scoring: Scoring = Scoring(), order: str = "agg_first", assoc: str = "assoc") -> str:
    """CTEs of ``score_sql`` and pk, top: the k best packages. Runs in Spark and DuckDB over CTEs or views postings, mentions and ``assoc``."""
    n = len(types)
    s = [f"s{i}.score" for i in range(n)]
    total = " + ".join(s)
    pkg = {"sum": total, "guarded": f"CASE WHEN {' AND '.join(x + ' > 0' for x in s)} THEN {total} ELSE 0 END", "min": f"LEAST({', '.join(s)})" if n > 1 else s[0], "max": f"GREATEST({', '.join(s)})" if n > 1 else s[0], "wsum": " + ".join(f"{i + 1} * {x}" for i, x in enumerate(s))}[scoring.package.name]
    keys = ", ".join(f"a.e_{i + 1}" for i in range(n))
    joins = " ".join(f"JOIN es s{i} ON s{i}.etype = '{t}' AND s{i}.entity_id = a.e_{i + 1}" + ("" if i == 0 else f" AND s{i}.query_id = s0.query_id") for i, t in enumerate(types))
    ks = ", ".join(f"({q.query_id}, {q.k})" for q in queries)
    bare = ", ".join(f"e_{i + 1}" for i in range(n))
    return (
        f"{score_sql(queries, scoring, order)}, pk AS (SELECT s0.query_id, {keys}, CAST({pkg} AS BIGINT) AS score FROM {assoc} a {joins}), ks(query_id, k) AS (VALUES {ks}), "
        f"rk AS (SELECT *, CAST(ROW_NUMBER() OVER (PARTITION BY query_id ORDER BY score DESC, {bare}) AS INT) AS rank FROM pk), "
        f"top AS (SELECT CAST(rk.query_id AS BIGINT) AS query_id, rank, {bare}, score FROM rk JOIN ks USING (query_id) WHERE rank <= k)"
    )


def exact_topk_sql(corpus: Corpus, queries: list[Query], scoring: Scoring = Scoring()) -> DataFrame:
    """The same through Spark SQL."""
    corpus.postings.createOrReplaceTempView("packrank_postings")
    corpus.mentions.createOrReplaceTempView("packrank_mentions")
    corpus.associations.createOrReplaceTempView("packrank_assoc")
    pre = "WITH postings AS (SELECT * FROM packrank_postings), mentions AS (SELECT * FROM packrank_mentions), assoc AS (SELECT * FROM packrank_assoc), "
    return corpus.spark.sql(pre + topk_sql(queries, corpus.types, scoring) + " SELECT * FROM top")
