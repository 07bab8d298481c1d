"""Terms and relevance."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

LETTERS = "[^a-zà-ÿ]+"


def tokens(text: Column) -> Column:
    """Runs of lower-case letters."""
    return F.filter(F.split(F.lower(F.coalesce(text, F.lit(""))), LETTERS), lambda w: w != "")


def strip_html(html: Column) -> Column:
    x = F.regexp_replace(F.coalesce(html, F.lit("")), "(?is)<(script|style)[^>]*>.*?</\\1>|<!--.*?-->", " ")
    return F.regexp_replace(x, "<[^>]*>", " ")


def term_counts(docs: DataFrame, text: str = "text", doc: str = "doc_id") -> DataFrame:
    """(term, doc_id, tf)."""
    t = docs.select(F.col(doc).cast("long").alias("doc_id"), F.explode_outer(tokens(F.col(text))).alias("term")).where("term IS NOT NULL")
    return t.groupBy("term", "doc_id").agg(F.count("*").alias("tf"))


def relevance(counts: DataFrame, kind: str = "tf", scale: int = 1_000_000, k1: float = 1.2, b: float = 0.75) -> DataFrame:
    """(term, doc_id, impact) with whole impacts: binary, tf, log_tf, tf_idf or bm25; real values are rounded after scaling, before any sum."""
    if kind == "binary":
        return counts.select("term", "doc_id", F.lit(1).cast("long").alias("impact"))
    if kind == "tf":
        return counts.select("term", "doc_id", F.col("tf").cast("long").alias("impact"))
    if kind == "log_tf":
        return counts.select("term", "doc_id", F.round((1 + F.log("tf")) * scale).cast("long").alias("impact"))
    lens = counts.groupBy("doc_id").agg(F.sum("tf").alias("len"))
    df = counts.groupBy("term").agg(F.count("*").alias("df"))
    n = lens.agg(F.count("*").alias("n"), F.avg("len").alias("avg"))
    x = counts.join(df, "term").join(lens, "doc_id").crossJoin(F.broadcast(n))  # one row
    idf = F.log(1 + (F.col("n") - F.col("df") + 0.5) / (F.col("df") + 0.5))
    if kind == "tf_idf":
        v = (1 + F.log("tf")) * F.log(F.col("n") / F.col("df"))
    elif kind == "bm25":
        v = idf * F.col("tf") * (k1 + 1) / (F.col("tf") + k1 * (1 - b + b * F.col("len") / F.col("avg")))
    else:
        raise ValueError(f"unknown relevance {kind}")
    return x.select("term", "doc_id", F.round(v * scale).cast("long").alias("impact"))


def register(spark: SparkSession) -> None:
    """SQL names: the table function ``tokens_of(text)`` gives a row for each token."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="token string")
    class TokensOf:
        def eval(self, text: str):
            import re

            for w in re.split("[^a-zà-ÿ]+", (text or "").lower()):
                if w:
                    yield (w,)

    spark.udtf.register("tokens_of", TokensOf)
