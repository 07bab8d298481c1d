"""Orders as documents: their parts' words are terms weighted by quantity, their customers, suppliers and parts are the entities."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import Corpus, Query
from .others import word_id
from .tables import load_table

ASSOCIATIONS = {
    "same_nation": ("customer", "supplier"),
    "traded_same_nation": ("customer", "supplier"),
    "customer_part_local": ("customer", "part"),
    "triple_local": ("customer", "supplier", "part"),
    "part_supplier": ("part", "supplier"),
    "via_nation": ("customer", "nation", "supplier"),
}


def postings(spark: SparkSession, sf_dir: str, terms: list[str] | None = None) -> DataFrame:
    """One shuffle by (term, order) with partial sums. Of words, brands and types only those in ``terms`` travel, if it is given; the caller filters the rest."""
    line = load_table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", F.col("l_quantity").cast("long").alias("q"), "l_returnflag")
    part = load_table(spark, sf_dir, "part").select(F.col("p_partkey").alias("l_partkey"), F.array_distinct(F.concat(F.transform(F.split("p_name", " "), lambda w: F.concat(F.lit("w:"), w)), F.array(F.concat(F.lit("b:"), "p_brand"), F.concat(F.lit("t:"), "p_type")))).alias("terms"))
    order = load_table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), F.concat(F.lit("p:"), "o_orderpriority").alias("p"))
    if terms is not None:
        part = part.withColumn("terms", F.filter("terms", lambda w: w.isin(*terms)))
        if not any(t.startswith(("f:", "p:")) for t in terms):
            x = line.drop("l_returnflag").join(part.where(F.size("terms") > 0), "l_partkey").join(order.drop("p"), "l_orderkey")
            return x.select(F.col("l_orderkey").alias("doc_id"), "q", F.explode("terms").alias("term")).groupBy("term", "doc_id").agg(F.sum("q").alias("impact"))
    x = line.join(part, "l_partkey").join(order, "l_orderkey")
    x = x.select(F.col("l_orderkey").alias("doc_id"), "q", F.explode_outer(F.concat("terms", F.array(F.concat(F.lit("f:"), "l_returnflag"), F.col("p")))).alias("term"))
    return x.groupBy("term", "doc_id").agg(F.sum("q").alias("impact"))


def mentions(spark: SparkSession, sf_dir: str) -> DataFrame:
    line, order = load_table(spark, sf_dir, "lineitem"), load_table(spark, sf_dir, "orders")
    nation = load_table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("o_custkey"), "c_nationkey")
    bought = line.select("l_orderkey").distinct().join(order.select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey"), "l_orderkey")
    row = lambda t, df, e: df.select(F.lit(t).alias("etype"), F.col("l_orderkey").cast("long").alias("doc_id"), F.col(e).cast("long").alias("entity_id"))
    return row("customer", bought, "o_custkey").union(row("supplier", line, "l_suppkey").distinct()).union(row("part", line, "l_partkey").distinct()).union(row("nation", bought.join(nation, "o_custkey"), "c_nationkey"))


def associations(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    c = load_table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey")
    s = load_table(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey")
    same = c.join(s, c.c_nationkey == s.s_nationkey)
    if name == "same_nation":
        return same.select(F.col("c_custkey").alias("e_1"), F.col("s_suppkey").alias("e_2"))
    if name == "via_nation":
        return same.select(F.col("c_custkey").alias("e_1"), F.col("c_nationkey").cast("long").alias("e_2"), F.col("s_suppkey").alias("e_3"))
    line = load_table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey")
    if name == "part_supplier":
        return line.select(F.col("l_partkey").alias("e_1"), F.col("l_suppkey").alias("e_2")).distinct()
    order = load_table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), F.col("o_custkey").alias("c_custkey"))
    local = line.join(order, "l_orderkey").join(c, "c_custkey").join(s.withColumnRenamed("s_suppkey", "l_suppkey").withColumnRenamed("s_nationkey", "c_nationkey"), ["l_suppkey", "c_nationkey"])
    cols = {"traded_same_nation": ["c_custkey", "l_suppkey"], "customer_part_local": ["c_custkey", "l_partkey"], "triple_local": ["c_custkey", "l_suppkey", "l_partkey"]}[name]
    return local.select(*(F.col(x).alias(f"e_{i + 1}") for i, x in enumerate(cols))).distinct()


def nation_sides(spark: SparkSession, sf_dir: str, scores: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(e_1, nation, s_1) of the customers and (e_2, nation, s_2) of the suppliers with scores, whose pairs of one nation are the association same_nation."""
    of = lambda t: scores.where(F.col("etype") == t).select("entity_id", "score")
    c = load_table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("entity_id"), F.col("c_nationkey").alias("nation")).join(of("customer"), "entity_id")
    s = load_table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("entity_id"), F.col("s_nationkey").alias("nation")).join(of("supplier"), "entity_id")
    return c.select(F.col("entity_id").alias("e_1"), "nation", F.col("score").alias("s_1")), s.select(F.col("entity_id").alias("e_2"), "nation", F.col("score").alias("s_2"))


def nations(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(etype, entity_id, grp) of customers and suppliers, whose pairs of one nation are the association same_nation."""
    c = load_table(spark, sf_dir, "customer").select(F.lit("customer").alias("etype"), F.col("c_custkey").cast("long").alias("entity_id"), F.col("c_nationkey").alias("grp"))
    s = load_table(spark, sf_dir, "supplier").select(F.lit("supplier").alias("etype"), F.col("s_suppkey").cast("long").alias("entity_id"), F.col("s_nationkey").alias("grp"))
    return c.union(s).where("grp IS NOT NULL")


def drawn(keys: list[str], prefixes: str) -> Column:
    """Whether the tuple's MD5 starts with one of the hex digits; any engine draws the same."""
    return F.substring(F.md5(F.concat_ws("-", *keys)), 1, 1).isin(*prefixes)


def thinned(assoc: DataFrame, prefixes: str) -> DataFrame:
    """Tuples that are drawn."""
    return assoc.where(drawn(assoc.columns, prefixes))


def corpus(spark: SparkSession, sf_dir: str, name: str = "traded_same_nation", queries: list[Query] | None = None) -> Corpus:
    """With ``queries``, postings of their terms only."""
    terms = sorted({w for q in queries for ws in q.words.values() for w in ws}) if queries else None
    return Corpus(ASSOCIATIONS[name], postings(spark, sf_dir, terms), mentions(spark, sf_dir), associations(spark, sf_dir, name))


#: Entity types of the corpus of local lines, and the column each comes from.
LOCAL_TYPES = {"customer": "o_custkey", "supplier": "l_suppkey", "part": "l_partkey", "nation": "c_nationkey", "brand": "p_brand", "kind": "p_type", "size": "p_size", "segment": "c_mktsegment", "status": "o_orderstatus", "priority": "o_orderpriority"}
_NAMES = ("brand", "kind", "segment", "status", "priority")


def local_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, q, terms and a column for each of LOCAL_TYPES, of the lines whose customer and supplier are of one nation. Names become ids by MD5."""
    s = load_table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), F.col("s_nationkey").alias("c_nationkey"))
    x = load_table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_quantity")
    x = x.join(load_table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey", "o_orderstatus", "o_orderpriority"), "l_orderkey")
    x = x.join(load_table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("o_custkey"), "c_nationkey", "c_mktsegment"), "o_custkey").join(s, ["l_suppkey", "c_nationkey"])
    x = x.join(load_table(spark, sf_dir, "part").select(F.col("p_partkey").alias("l_partkey"), "p_name", "p_brand", "p_type", "p_size"), "l_partkey")
    terms = F.array_distinct(F.transform(F.split("p_name", " "), lambda w: F.concat(F.lit("w:"), w)))
    return x.select(F.col("l_orderkey").alias("doc_id"), F.col("l_quantity").cast("long").alias("q"), terms.alias("terms"), *((word_id(F.col(c)) if t in _NAMES else F.col(c).cast("long")).alias(t) for t, c in LOCAL_TYPES.items()))


def local_corpus(wide: DataFrame, types: tuple[str, ...]) -> Corpus:
    p = wide.select("doc_id", "q", F.explode("terms").alias("term")).groupBy("term", "doc_id").agg(F.sum("q").alias("impact"))
    m = wide.select("doc_id", F.explode(F.array(*(F.struct(F.lit(t).alias("etype"), F.col(t).alias("entity_id")) for t in types))).alias("m")).select("m.etype", "doc_id", "m.entity_id").distinct()
    return Corpus(types, p, m, wide.select(*(F.col(t).alias(f"e_{i + 1}") for i, t in enumerate(types))).distinct())


LOCAL_SQL = (
    "WITH wide AS (SELECT l_orderkey AS doc_id, CAST(l_quantity AS BIGINT) AS q, p_name, "
    + ", ".join((f"('0x' || substr(md5({c}), 1, 15))::BIGINT" if t in _NAMES else f"{c}::BIGINT") + f' AS "{t}"' for t, c in LOCAL_TYPES.items())
    + " FROM lineitem JOIN orders ON o_orderkey = l_orderkey JOIN customer ON c_custkey = o_custkey JOIN supplier ON s_suppkey = l_suppkey AND s_nationkey = c_nationkey JOIN part ON p_partkey = l_partkey), "
    "postings AS (SELECT term, doc_id, sum(q)::BIGINT AS impact FROM (SELECT doc_id, q, unnest(list_distinct(list_transform(string_split(p_name, ' '), lambda w: 'w:' || w))) AS term FROM wide) GROUP BY ALL), "
    "mentions AS (" + " UNION ALL ".join(f"SELECT DISTINCT '{t}' AS etype, doc_id, \"{t}\" AS entity_id FROM wide" for t in LOCAL_TYPES) + ")"
)

#: DuckDB form, written on its own.
SQL = r"""
WITH lines AS (SELECT l.l_orderkey AS doc_id, l.l_suppkey, l.l_partkey, l.l_returnflag, CAST(l.l_quantity AS BIGINT) AS q, p.p_name, p.p_brand, p.p_type, o.o_orderpriority, o.o_custkey
  FROM lineitem l JOIN part p ON p.p_partkey = l.l_partkey JOIN orders o ON o.o_orderkey = l.l_orderkey),
line_terms AS (
  SELECT doc_id, q, unnest(list_distinct(list_transform(string_split(p_name, ' '), lambda w: 'w:' || w))) AS term FROM lines
  UNION ALL SELECT doc_id, q, 'b:' || p_brand FROM lines UNION ALL SELECT doc_id, q, 't:' || p_type FROM lines
  UNION ALL SELECT doc_id, q, 'f:' || l_returnflag FROM lines UNION ALL SELECT doc_id, q, 'p:' || o_orderpriority FROM lines),
postings AS (SELECT term, doc_id, SUM(q)::BIGINT AS impact FROM line_terms GROUP BY term, doc_id),
mentions AS (
  SELECT DISTINCT 'customer' AS etype, l.l_orderkey AS doc_id, o.o_custkey AS entity_id FROM lineitem l JOIN orders o ON o.o_orderkey = l.l_orderkey
  UNION ALL SELECT DISTINCT 'supplier', l_orderkey, l_suppkey FROM lineitem UNION ALL SELECT DISTINCT 'part', l_orderkey, l_partkey FROM lineitem
  UNION ALL SELECT DISTINCT 'nation', l.l_orderkey, c.c_nationkey::BIGINT FROM lineitem l JOIN orders o ON o.o_orderkey = l.l_orderkey JOIN customer c ON c.c_custkey = o.o_custkey),
local AS (SELECT DISTINCT o.o_custkey AS c, l.l_suppkey AS s, l.l_partkey AS p FROM lineitem l JOIN orders o ON o.o_orderkey = l.l_orderkey JOIN customer c ON c.c_custkey = o.o_custkey JOIN supplier s ON s.s_suppkey = l.l_suppkey AND s.s_nationkey = c.c_nationkey)
"""
ASSOC_SQL = {
    "same_nation": "SELECT c_custkey AS e_1, s_suppkey AS e_2 FROM customer JOIN supplier ON c_nationkey = s_nationkey",
    "traded_same_nation": "SELECT DISTINCT c AS e_1, s AS e_2 FROM local",
    "customer_part_local": "SELECT DISTINCT c AS e_1, p AS e_2 FROM local",
    "triple_local": "SELECT c AS e_1, s AS e_2, p AS e_3 FROM local",
    "part_supplier": "SELECT DISTINCT l_partkey AS e_1, l_suppkey AS e_2 FROM lineitem",
    "via_nation": "SELECT c_custkey AS e_1, c_nationkey::BIGINT AS e_2, s_suppkey AS e_3 FROM customer JOIN supplier ON c_nationkey = s_nationkey",
}
