"""Measures of cost and of how queries behave."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.scoring import Scoring
from ..model import Corpus, Query, local
from .exact import best, entity_scores, packages
from .two_phase import depths_exact, ranked


def assoc_probability(corpus: Corpus) -> DataFrame:
    """associations, and millionths of all tuples of mentioned entities they make up (whole number)."""
    sizes = [corpus.mentions.where(F.col("etype") == t).agg(F.countDistinct("entity_id").alias(f"n{i}")) for i, t in enumerate(corpus.types)]
    a = corpus.associations.agg(F.count("*").alias("associations"))
    x = reduce(lambda p, q: p.crossJoin(q), sizes, a)  # one row each
    total = reduce(lambda p, q: p * q, [F.col(f"n{i}").cast("decimal(38,0)") for i in range(len(sizes))])
    return x.select("associations", F.floor(F.col("associations").cast("decimal(38,0)") * 1_000_000 / total).cast("long").alias("p_millionths"))


def ranking_coefficients(corpus: Corpus, queries: list[Query], scoring: Scoring, kind: str = "membership") -> DataFrame:
    """query_id, etype, depth, k, c_milli: depth over k in thousandths."""
    d = depths_exact(corpus, queries, scoring, kind)
    ks = local(corpus.spark, [(q.query_id, q.k) for q in queries], "query_id long, k int")
    return d.join(F.broadcast(ks), "query_id").select("query_id", "etype", "depth", "k", F.floor(F.col("depth") * 1000 / F.col("k")).cast("long").alias("c_milli"))


def coefficient_distribution(coefficients: DataFrame) -> DataFrame:
    """Histogram of the coefficient with equal weights of queries and types: whole coefficient, cases."""
    return coefficients.groupBy(F.floor(F.col("c_milli") / 1000).cast("long").alias("c")).agg(F.count("*").alias("cases"))


def wasted_entities(corpus: Corpus, queries: list[Query], scoring: Scoring) -> DataFrame:
    """query_id, etype, wasted: entities ranked at or above the depth that are in no top package."""
    s = ranked(entity_scores(corpus, queries, scoring))
    top = best(packages(corpus, s, queries, scoring), corpus.keys, queries)
    used = reduce(lambda a, b: a.union(b), [top.select("query_id", F.lit(t).alias("etype"), F.col(k).alias("entity_id")) for t, k in zip(corpus.types, corpus.keys, strict=True)]).distinct()
    d = depths_exact(corpus, queries, scoring, "membership")
    x = s.join(d, ["query_id", "etype"]).where("rnk <= depth").join(used, ["query_id", "etype", "entity_id"], "left_anti")
    return x.groupBy("query_id", "etype").agg(F.count("*").alias("wasted"))


def random_access_cost(corpus: Corpus) -> DataFrame:
    """etype, entities, docs, mean and mention-weighted mean of documents to read for one entity, in thousandths."""
    n = corpus.mentions.groupBy("etype", "entity_id").agg(F.count("*").alias("n"))
    return n.groupBy("etype").agg(F.count("*").alias("entities"), F.sum("n").alias("mentions"), F.floor(F.sum("n") * 1000 / F.count("*")).cast("long").alias("mean_milli"), F.floor(F.sum(F.col("n") * F.col("n")) * 1000 / F.sum("n")).cast("long").alias("weighted_milli"))


def space(corpus: Corpus, top: DataFrame) -> DataFrame:
    """Bytes by structure at 16 for a mention or an association's member pair, 24 for a posting or heavy entity."""
    size = lambda name, df, b: df.agg(F.lit(name).alias("what"), (F.count("*") * b).alias("bytes"))
    return size("postings", corpus.postings, 24).union(size("mentions", corpus.mentions, 16)).union(size("associations", corpus.associations, 8 * len(corpus.types))).union(size("heavy", top, 24))


def time_gained(joint: dict[int, float], two_phase: dict[int, float], coefficients: dict[int, float], spark, bins: int = 5) -> DataFrame:
    """bin, queries, mean coefficient, difference (joint minus two-phase, so a gain is negative) and what was saved, in equally filled bins of the coefficient."""
    rows = spark.createDataFrame([(i, float(coefficients[i]), joint[i] - two_phase[i]) for i in joint], "query_id long, c double, diff double")
    x = rows.withColumn("bin", F.ntile(bins).over(Window.orderBy("c", "query_id")))  # a row for each query of the workload
    return x.groupBy("bin").agg(F.count("*").alias("queries"), F.avg("c").alias("c"), F.avg("diff").alias("difference"), (-F.avg("diff")).alias("saved"))


def relative_gain(t_new: float, t_old: float) -> float:
    return (t_old - t_new) / t_old


def slope(points: list[tuple[float, float]]) -> float:
    """Exponent of growth, from a log-log fit."""
    import math

    xs, ys = [math.log(a) for a, _ in points], [math.log(b) for _, b in points]
    mx, my = sum(xs) / len(xs), sum(ys) / len(ys)
    return sum((x - mx) * (y - my) for x, y in zip(xs, ys, strict=True)) / sum((x - mx) ** 2 for x in xs)


def recall(found: DataFrame, truth: DataFrame, keys: list[str]) -> float:
    n = truth.count()
    return 1.0 if not n else truth.join(found, ["query_id", *keys], "left_semi").count() / n
