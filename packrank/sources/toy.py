"""The worked example: 18 documents, two types, four packages. Impacts are ten times the printed scores; the order within a list is given."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ..model import Corpus, Query, local

# Fixed values of the example.
LISTS = {"w1": [(5, 10), (3, 8), (6, 5), (8, 2), (7, 2)], "w2": [(1, 10), (7, 9), (4, 6), (2, 2), (9, 1)], "w3": [(13, 7), (18, 5), (15, 2), (16, 1), (10, 1)]}
T1 = [(1, 2), (2, 2), (3, 1), (4, 1), (5, 1), (5, 2), (6, 3), (6, 5), (7, 1), (7, 3), (8, 2), (8, 3), (9, 3), (9, 5)]
T2 = [(10, 1), (10, 3), (13, 1), (15, 3), (16, 1), (18, 2)]
PACKAGES = [(2, 1), (2, 2), (1, 3), (5, 2)]
QUERY = Query(1, 1, {"T1": ("w1", "w2"), "T2": ("w3",)})
CAP = 3


def corpus(spark: SparkSession) -> Corpus:
    postings = local(spark, [(w, d, s, i) for w, ds in LISTS.items() for i, (d, s) in enumerate(ds)], "term string, doc_id long, impact long, band int")
    mentions = local(spark, [("T1", *x) for x in T1] + [("T2", *x) for x in T2], "etype string, doc_id long, entity_id long")
    return Corpus(("T1", "T2"), postings, mentions, local(spark, PACKAGES, "e_1 long, e_2 long"))


def caps(spark: SparkSession) -> DataFrame:
    return local(spark, [(w, t, CAP) for t, ws in QUERY.words.items() for w in ws], "term string, etype string, max_card long")


#: DuckDB form of the example's tables.
SQL = (
    "WITH postings(term, doc_id, impact, band) AS (VALUES " + ", ".join(f"('{w}', {d}, {s}, {i})" for w, ds in LISTS.items() for i, (d, s) in enumerate(ds)) + "), "
    "mentions(etype, doc_id, entity_id) AS (VALUES " + ", ".join(f"('{t}', {d}, {e})" for t, ms in (("T1", T1), ("T2", T2)) for d, e in ms) + "), "
    "assoc(e_1, e_2) AS (VALUES " + ", ".join(map(str, PACKAGES)) + "), "
    "qt(etype, term) AS (VALUES ('T1', 'w1'), ('T1', 'w2'), ('T2', 'w3')) "
)
