"""What the operators share: table access, word splitting, durable intermediate tables, component labelling."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Separators of words: space and code points 9 to 13. A word is a maximal run of anything else.
WORD_GAP = "[\\x20\\x09-\\x0D]+"
WORD_CHAR = "[^\\x20\\x09-\\x0D]"
MAX_LONG = (1 << 63) - 1
#: Session setting of Spark: shuffle files are removed at the end of the action that made them.
SHUFFLES_GO = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def text_of(name: str = "text"):
    """Null text counts as empty everywhere."""
    return F.coalesce(F.col(name), F.lit(""))


def words_of(text):
    return F.filter(F.split(text, WORD_GAP), lambda w: w != "")


def set_aside(docs: DataFrame, *keep: str) -> DataFrame:
    """The columns ``keep`` and all others packed as ``_rest``, so that working columns clash with none of them."""
    others = [c for c in docs.columns if c not in keep]
    return docs.select(*keep, F.struct(*(F.col(f"`{c}`") for c in others)).alias("_rest") if others else F.lit(None).alias("_rest"))


def brought_back(docs: DataFrame, *keep: str) -> list:
    """Columns of ``docs`` in their order, from a frame that ``set_aside`` made."""
    return [F.col(c) if c in keep else F.col("_rest").getField(c).alias(c) for c in docs.columns]


def shared_dir(spark: SparkSession) -> str:
    """The folder named by ``spark.checkpoint.dir``. Where that is unset, a folder of our own on a local master (tests); on a cluster, whose machines would not see it, an error."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    own = getattr(spark, "_packrank_shared", None)
    if own is None:
        own = tempfile.mkdtemp(prefix="packrank-")
        spark._packrank_shared = own
    return own


def durable(df: DataFrame) -> DataFrame:
    """Write ``df`` as Parquet into the shared folder and read it back.

    Lineage ends there, so a lost executor costs only the tasks it ran, and the data are compressed columns. Shuffle files of the write go when it ends
    (they would else stay until the driver's garbage collector finds them).
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/t-{uuid.uuid4().hex}"
    before = spark.conf.get(SHUFFLES_GO, None)
    if before is None:  # a Spark without this setting
        df.write.parquet(path)
    else:
        spark.conf.set(SHUFFLES_GO, "true")
        try:
            df.write.parquet(path)
        finally:
            spark.conf.set(SHUFFLES_GO, before)
    _written(spark).append(path)
    return spark.read.schema(df.schema).parquet(path)


def _written(spark: SparkSession) -> list[str]:
    """Paths of the session's intermediate tables that are still there."""
    if not hasattr(spark, "_packrank_written"):
        spark._packrank_written = []
    return spark._packrank_written


def discard(*tables: DataFrame) -> None:
    """Remove tables that ``durable`` wrote, once all that was made of them is written too."""
    for df in tables:
        folders = {x.rsplit("/", 1)[0].rsplit("/", 1)[-1] for x in df.inputFiles()}
        for path in [p for p in _written(df.sparkSession) if p.rsplit("/", 1)[-1] in folders]:
            _remove(df.sparkSession, path)


def _remove(spark: SparkSession, path: str) -> None:
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)
    _written(spark).remove(path)


def drop_unused(docs: DataFrame) -> None:
    """Remove the session's intermediate tables, but those that ``docs`` reads. For a caller whose earlier results are written, as those of a pipeline's stages are.

    A frame that reads no files may hold a plan over such tables, so nothing is removed then.
    """
    spark = docs.sparkSession
    read = docs.inputFiles()
    if not read:
        return
    folders = {x.rsplit("/", 1)[0].rsplit("/", 1)[-1] for x in read}
    for path in [p for p in _written(spark) if p.rsplit("/", 1)[-1] not in folders]:
        _remove(spark, path)


def smallest_reachable(edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(node, root): the smallest node each endpoint of an undirected edge can reach.

    Rounds of two steps over tables of edges: every node's larger neighbours are tied to its smallest one, then every
    node's smaller neighbours are. Edges never grow in number by more than the nodes; rounds are logarithmic in practice. Each round is
    written to the shared folder. Nodes are longs; loops are ignored.
    """
    cur = durable(edges.select(F.least(a, b).alias("a"), F.greatest(a, b).alias("b")).where("a < b").distinct())
    before = None
    while True:
        both = cur.select("a", "b").union(cur.select(F.col("b").alias("a"), F.col("a").alias("b")))
        low = both.groupBy("a").agg(F.least(F.min("b"), F.first("a")).alias("m"))
        large = both.join(low, "a").where("b > a").select(F.col("m").alias("a"), "b").where("a < b").distinct()
        low2 = large.groupBy("b").agg(F.min("a").alias("m"))
        small = large.join(low2, "b")
        nxt = durable(small.select(F.col("m").alias("a"), "b").union(small.where("a > m").select(F.col("m").alias("a"), F.col("a").alias("b"))).distinct())
        sig = nxt.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")), F.countDistinct("b")).first()
        cur = nxt
        if tuple(sig) == before or sig[0] == sig[2] and _is_star(cur):
            break
        before = tuple(sig)
    return cur.select(F.col("b").alias("node"), F.col("a").alias("root")).union(cur.select(F.col("a").alias("node"), F.col("a").alias("root"))).distinct()


def _is_star(edges: DataFrame) -> bool:
    return edges.alias("x").join(edges.alias("y"), F.col("x.a") == F.col("y.b"), "left_semi").isEmpty()
