"""Impact-ordered lists in blocks or bands, cardinalities, heavy entities and caps."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..model import local

#: Shares of a list, in thousandths, that bands 0, 1, 2, ... reach up to, each four times the one before; the last band holds the rest.
BAND_ENDS = (8, 32, 125, 500)


def exact_blocks(postings: DataFrame, rows: int = 1) -> DataFrame:
    """``band`` numbers blocks of so many postings by descending impact, ties by document. One ordered pass over each list: for lists that fit in a task."""
    w = Window.partitionBy("term").orderBy(F.desc("impact"), "doc_id")
    return postings.withColumn("band", F.floor((F.row_number().over(w) - 1) / rows).cast("int"))


def bands(postings: DataFrame, ends=BAND_ENDS) -> DataFrame:
    """``band`` from a histogram of (term, impact): levels are never split, no list is sorted as a whole. The histogram has a row for each level of a term."""
    h = postings.groupBy("term", "impact").agg(F.count("*").alias("n"))
    down = Window.partitionBy("term").orderBy(F.desc("impact")).rowsBetween(Window.unboundedPreceding, -1)
    h = h.withColumn("before", F.coalesce(F.sum("n").over(down), F.lit(0))).withColumn("all", F.sum("n").over(Window.partitionBy("term")))
    band = F.lit(len(ends))
    for i, e in reversed(list(enumerate(ends))):
        band = F.when(F.col("before") * 1000 < F.col("all") * e, F.lit(i)).otherwise(band)
    return postings.join(h.select("term", "impact", band.cast("int").alias("band")), ["term", "impact"]).select("term", "doc_id", "impact", "band")


def band_stats(banded: DataFrame) -> DataFrame:
    return banded.groupBy("term", "band").agg(F.count("*").alias("n"), F.max("impact").alias("hi"), F.min("impact").alias("lo"))


def write_index(banded: DataFrame, path: str, buckets: int = 64, files: int = 200) -> None:
    """Term buckets as folders; inside, files hold ranges of (term, band), so filters on both skip files and row groups."""
    x = banded.withColumn("term_bucket", F.pmod(F.xxhash64("term"), F.lit(buckets)).cast("int"))
    x.repartitionByRange(files, "term_bucket", "term", "band", "doc_id").sortWithinPartitions("term_bucket", "term", "band").write.mode("overwrite").partitionBy("term_bucket").parquet(path)


def read_index(spark, path: str, terms: list[str], buckets: int = 64) -> DataFrame:
    """Only the folders and row groups of the terms."""
    want = local(spark, [(t,) for t in terms], "term string").select(F.pmod(F.xxhash64("term"), F.lit(buckets)).alias("b")).distinct()
    ids = [r["b"] for r in want.collect()]
    return spark.read.parquet(path).where(F.col("term_bucket").isin(ids) & F.col("term").isin(terms)).drop("term_bucket")


def fused(postings: DataFrame, mentions: DataFrame) -> DataFrame:
    """Postings of documents that mention a type, already joined: (term, etype, entity_id, doc_id, impact)."""
    return postings.join(mentions, "doc_id").select("term", "etype", "entity_id", "doc_id", "impact")


def write_met(banded: DataFrame, mentions: DataFrame, asked: DataFrame, path: str) -> DataFrame:
    """The lists that a type asks for (``asked``: etype, term), joined with its mentions once and stored by list and band: (entity_id, impact, etype, term, band). A slice is read by
    its folders and meets no mentions."""
    x = banded.join(F.broadcast(asked), "term").join(mentions, ["etype", "doc_id"]).select("entity_id", "impact", "etype", "term", "band")
    x.write.partitionBy("etype", "term", "band").parquet(path)
    return x.sparkSession.read.schema(x.schema).parquet(path)


def cardinalities(postings: DataFrame, mentions: DataFrame, agg=None) -> DataFrame:
    """(term, etype, entity_id, card, score): documents of the list that mention the entity, and its aggregate over them."""
    a = agg.agg(F.col("impact"), F.lit(1).cast("long")) if agg else F.sum("impact")
    return postings.join(mentions, "doc_id").groupBy("term", "etype", "entity_id").agg(F.count("*").alias("card"), a.alias("score"))


def heavy(cards: DataFrame, mentions: DataFrame, share: float = 0.01) -> tuple[DataFrame, DataFrame]:
    """(card_top, card_cap). The largest ``share`` of a type's entities (at least one if share > 0) by cardinality in each list, ties to small ids, with exact scores; the cap bounds all others."""
    size = mentions.groupBy("etype").agg(F.countDistinct("entity_id").alias("entities"))
    top = F.when(F.lit(share) > 0, F.greatest(F.lit(1), F.floor(F.col("entities") * share))).otherwise(0)
    w = Window.partitionBy("term", "etype").orderBy(F.desc("card"), "entity_id")
    r = cards.join(F.broadcast(size), "etype").withColumn("rn", F.row_number().over(w)).withColumn("x", top)
    caps = r.groupBy("term", "etype").agg(F.coalesce(F.max(F.when(F.col("rn") > F.col("x"), F.col("card"))), F.lit(0)).cast("long").alias("max_card"))
    return r.where("rn <= x").select("term", "etype", "entity_id", "card", "score"), caps


def impact_histogram(postings: DataFrame, mentions: DataFrame, width: int = 10) -> DataFrame:
    """(term, etype, entity_id, bin, n): score distributions of entities, which a depth estimate needs and which rival the corpus in size."""
    return postings.join(mentions, "doc_id").groupBy("term", "etype", "entity_id", F.floor(F.col("impact") / width).alias("bin")).agg(F.count("*").alias("n"))


def append_documents(banded: DataFrame, top: DataFrame, caps: DataFrame, postings: DataFrame, mentions: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(postings with bands, heavy entities, caps) after a batch of new documents, given by its postings and mentions.

    A new posting goes to the first band whose least impact it reaches, so bands stay in order. Scores of heavy entities stay exact: the batch's aggregates (sums) are added.
    Caps grow by the batch's largest cardinality among the others: a bound until cardinalities are counted anew. New lists are one band.
    """
    edges = band_stats(banded).groupBy("term").agg(F.sort_array(F.collect_list(F.struct("band", "lo"))).alias("edges"))
    fits = F.filter("edges", lambda x: F.col("impact") >= x["lo"])
    band = F.when(F.col("edges").isNull(), 0).when(F.size(fits) > 0, F.element_at(fits, 1)["band"]).otherwise(F.element_at("edges", -1)["band"])
    new = postings.join(F.broadcast(edges), "term", "left").select("term", "doc_id", "impact", band.cast("int").alias("band"))
    cards = cardinalities(postings, mentions).withColumnRenamed("card", "c").withColumnRenamed("score", "s")
    key = ["term", "etype", "entity_id"]
    grown = top.join(cards, key, "left").select(*key, (F.col("card") + F.coalesce("c", F.lit(0))).alias("card"), (F.col("score") + F.coalesce("s", F.lit(0))).alias("score"))
    more = cards.join(top.select(*key), key, "left_anti").groupBy("term", "etype").agg(F.max("c").alias("max_card"))
    both = caps.select("term", "etype", "max_card").unionByName(more).groupBy("term", "etype").agg(F.sum("max_card").alias("max_card"))
    return banded.unionByName(new), grown, both
