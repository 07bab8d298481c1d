"""Several impact-ordered lists merged into one by combined score, without looking any document up."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import Query
from ..operators.bounds import Index, Lists
from ..storage import durable


def merge_lists(index: Index, terms: tuple[str, ...], n: int) -> tuple[DataFrame, int]:
    """((doc_id, score) of the ``n`` documents with the largest sum of impacts over ``terms``, ties to small ids; postings read).

    Bands of all lists are read in step. A document's score lies between what was read and that plus the frontiers of the lists it was not met in. Reading ends when n scores are
    exact and no other document, met or not, can reach the last of them. What was read is kept as one row a document; the driver sees one row a round.
    """
    query = Query(0, n, {"": terms})
    lists = Lists(index, [query])
    terms = tuple(lists.terms)
    read, met = 0, None
    for band in range(lists.last_band + 1):
        new = index.postings.where(F.col("term").isin(*terms) & (F.col("band") == band)).groupBy("doc_id").agg(F.sum("impact").alias("lb"), F.collect_set("term").alias("seen"))
        read += lists.read(query, band, band)
        met = new if met is None else met.unionByName(new).groupBy("doc_id").agg(F.sum("lb").alias("lb"), F.array_distinct(F.flatten(F.collect_list("seen"))).alias("seen"))
        met = durable(met)
        edge = {w: lists.frontier(w, band) for w in terms}
        open_ = sum((F.when(F.array_contains("seen", w), F.lit(0)).otherwise(F.lit(x)) for w, x in edge.items()), F.lit(0))
        bounded = met.withColumn("ub", F.col("lb") + open_)
        best = bounded.orderBy(F.desc("lb"), "doc_id").limit(n)
        kth = best.agg(F.count("*").alias("n"), F.min("lb").alias("low"), F.sum(F.col("ub") - F.col("lb")).alias("gap")).first()
        # A list is a set of documents, so one met in a list is not met there again.
        if band == lists.last_band:
            break
        if kth["n"] == n and not kth["gap"] and kth["low"] > sum(edge.values()) and bounded.where(F.col("ub") >= kth["low"]).join(best.select("doc_id"), "doc_id", "left_anti").isEmpty():
            break
    return best.select("doc_id", F.col("lb").alias("score")), read
