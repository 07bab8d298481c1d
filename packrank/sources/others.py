"""Documents, pages, conversations and events."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.text import relevance, strip_html, term_counts
from ..model import Corpus
from .tables import load_table


def english(spark: SparkSession, sf_dir: str, clean: bool = False) -> DataFrame:
    """English documents; ``clean`` leaves out those labelled bad or toxic, unlabelled ones stay."""
    d = load_table(spark, sf_dir, "documents").where("lang = 'en'").select("doc_id", "text", "source", "lang")
    if not clean:
        return d
    bad = load_table(spark, sf_dir, "labels").where("quality = 0 OR toxic = 1").select("doc_id")
    return d.join(bad, "doc_id", "left_anti")


def word_type(term, n_types: int):
    """Type of a gazetteer word: first hex digit of its MD5, modulo."""
    return F.concat(F.lit("g"), (F.conv(F.substring(F.md5(term), 1, 1), 16, 10).cast("int") % n_types).cast("string"))


def word_id(term):
    """Id of a gazetteer word: 60 bits of its MD5."""
    return F.conv(F.substring(F.md5(term), 1, 15), 16, 10).cast("long")


def gazetteer_mentions(counts: DataFrame, n_types: int, low: int = 5, high: int = 30) -> DataFrame:
    """Words in ``low`` .. ``high`` thousandths of the documents are entities of ``n_types`` types, whatever the size of the corpus. The gazetteer's join is left to the planner."""
    n = counts.agg(F.countDistinct("doc_id")).first()[0]
    names = counts.groupBy("term").agg(F.count("*").alias("df")).where((F.col("df") * 1000).between(low * n, high * n)).select("term")
    return counts.join(names, "term").select(word_type(F.col("term"), n_types).alias("etype"), "doc_id", word_id(F.col("term")).alias("entity_id"))


def pattern_mentions(docs: DataFrame) -> DataFrame:
    """Hosts of e-mail addresses and IPv4 numbers as entities of types host and ip (id from MD5), and sources as type source."""
    found = lambda kind, rx: docs.select(F.lit(kind).alias("etype"), "doc_id", F.explode_outer(F.regexp_extract_all("text", F.lit(rx), 1)).alias("x")).where("x IS NOT NULL")
    x = found("host", "@([A-Za-z0-9-]+(?:\\.[A-Za-z0-9-]+)+)").union(found("ip", "\\b([0-9]{1,3}(?:\\.[0-9]{1,3}){3})\\b")).union(docs.select(F.lit("source"), "doc_id", "source"))
    return x.select("etype", "doc_id", word_id(F.col("x")).alias("entity_id")).distinct()


def cooccurring(mentions: DataFrame, t1: str, t2: str, min_support: int = 3, chi: float = 10.83, n_docs: int | None = None) -> DataFrame:
    """(e_1, e_2) of two types that share documents more often than chance: chi-square of the 2 x 2 table, in whole numbers.

    n (n11 n - n1 n2)^2 > chi n1 n2 (n - n1) (n - n2), cross-multiplied, positive dependence only.
    """
    a = mentions.where(F.col("etype") == t1).select("doc_id", F.col("entity_id").alias("e_1"))
    b = mentions.where(F.col("etype") == t2).select("doc_id", F.col("entity_id").alias("e_2"))
    n = n_docs or mentions.select("doc_id").distinct().count()
    both = a.join(b, "doc_id").groupBy("e_1", "e_2").agg(F.count("*").alias("n11")).where(F.col("n11") >= min_support)
    x = both.join(a.groupBy("e_1").agg(F.count("*").alias("n1")), "e_1").join(b.groupBy("e_2").agg(F.count("*").alias("n2")), "e_2")
    dec = lambda c: c.cast("decimal(38,0)")
    excess = F.col("n11") * n - F.col("n1") * F.col("n2")
    left = dec(excess) * dec(excess) * n * 100
    right = dec(F.col("n1") * F.col("n2")) * dec((n - F.col("n1")) * (n - F.col("n2"))) * round(chi * 100)
    return x.where((excess > 0) & (left > right)).select("e_1", "e_2")


def document_corpus(spark: SparkSession, sf_dir: str, n_types: int = 9, pair: tuple[int, int] = (0, 1), kind: str = "tf") -> Corpus:
    counts = term_counts(english(spark, sf_dir))
    m = gazetteer_mentions(counts, n_types)
    t1, t2 = (f"g{i}" for i in pair)
    return Corpus((t1, t2), relevance(counts, kind), m, cooccurring(m, t1, t2))


def page_corpus(spark: SparkSession, sf_dir: str) -> Corpus:
    """Pages: hosts and language segments of their addresses; pairs seen together."""
    p = load_table(spark, sf_dir, "pages")
    counts = term_counts(p.select(F.col("page_id").alias("doc_id"), strip_html(F.col("html")).alias("text")))
    host = F.regexp_extract("url", "^[a-z]+://([^/?#]+)", 1)
    lang = F.regexp_extract("url", "^[a-z]+://[^/?#]+/([a-z]{2})/", 1)
    x = p.select(F.col("page_id").alias("doc_id"), host.alias("h"), lang.alias("l"))
    m = x.where("h <> ''").select(F.lit("host").alias("etype"), "doc_id", word_id(F.col("h")).alias("entity_id")).union(x.where("l <> ''").select(F.lit("language"), "doc_id", word_id(F.col("l")))).distinct()
    pairs = x.where("h <> '' AND l <> ''").select(word_id(F.col("h")).alias("e_1"), word_id(F.col("l")).alias("e_2")).distinct()
    return Corpus(("host", "language"), relevance(counts, "tf"), m, pairs)


def conversation_corpus(spark: SparkSession, sf_dir: str) -> Corpus:
    """Turns; a document id is a 64-bit hash of conversation and turn, so a conversation may have any number of turns."""
    c = load_table(spark, sf_dir, "conversations").withColumn("doc_id", F.xxhash64("conv_id", "turn"))
    counts = term_counts(c)
    m = c.select(F.lit("conversation").alias("etype"), "doc_id", F.col("conv_id").alias("entity_id")).union(c.select(F.lit("role"), "doc_id", word_id(F.col("role")))).distinct()
    return Corpus(("conversation", "role"), relevance(counts, "tf"), m, c.select(F.col("conv_id").alias("e_1"), word_id(F.col("role")).alias("e_2")).distinct())


def event_corpus(spark: SparkSession, sf_dir: str, since: str | None = None, until: str | None = None) -> Corpus:
    """Events as documents; associations are the (user, key) pairs of purchases, of a window if bounds are given. They are a lazy view, so each query sees the window as it is."""
    e = load_table(spark, sf_dir, "events")
    key = F.get_json_object("props", "$.k").cast("long")
    impact = F.round(F.col("value") * 100).cast("long")
    p = e.select(F.explode(F.array(F.col("event_type"), F.concat(F.lit("h:"), F.hour("ts").cast("string")))).alias("term"), F.col("event_id").alias("doc_id"), impact.alias("impact"))
    m = e.select(F.lit("user").alias("etype"), F.col("event_id").alias("doc_id"), F.col("user_id").alias("entity_id")).union(e.select(F.lit("key"), "event_id", key)).union(e.select(F.lit("day"), "event_id", F.dayofyear("ts").cast("long"))).where("entity_id IS NOT NULL")
    bought = e.where("event_type = 'purchase'")
    if since:
        bought = bought.where(F.col("ts") >= F.lit(since).cast("timestamp"))
    if until:
        bought = bought.where(F.col("ts") < F.lit(until).cast("timestamp"))
    return Corpus(("user", "key"), p, m, bought.select(F.col("user_id").alias("e_1"), key.alias("e_2")).distinct())
