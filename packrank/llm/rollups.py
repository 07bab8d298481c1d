"""Token counts as delta-maintained rollups.

A batch is a set of signed rows: an insert adds a document's tokens, a delete takes them away, a revision does both. Its sums by source, language
and tokenizer version are written under the batch's own name, and the write of a name that is already committed does nothing; totals
are the sum over committed batches, so any batch may be sent again after a failure.
"""

from __future__ import annotations

import base64
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import text_of

TOKENIZER = "/opt/tokenizers/byte_bpe_50k.tiktoken"
VERSION = "byte_bpe_50k-1"
KEYS = ("source", "lang", "version")
#: Fixed value: the split pattern that belongs to this public vocabulary.
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"

_encodings: dict[str, object] = {}


def encoding(path: str):
    if path not in _encodings:
        import tiktoken

        with open(path, "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        _encodings[path] = tiktoken.Encoding("own", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens={})
    return _encodings[path]


def count_tokens(text: str, path: str = TOKENIZER) -> int:
    return len(encoding(path).encode_ordinary(text))


def with_tokens(docs: DataFrame, path: str = TOKENIZER, version: str = VERSION, also: dict | None = None) -> DataFrame:
    """doc_id, source, lang, n_tokens of whole texts (null text: 0), version. Texts go through Arrow a batch at a time. ``also``: further long columns by name, over ``text`` (never null)."""
    also = also or {}
    names = ["doc_id", "source", "lang", "n_tokens", *also]

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoding(path)
        for b in batches:
            texts = b.column(3)
            n = pa.array([len(enc.encode_ordinary(x.as_py() or "")) for x in texts], pa.int64())
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), b.column(2), n, *b.columns[4:]], names)

    slim = docs.select("doc_id", "source", "lang", text_of().alias("text"))
    slim = slim.select("*", *(x.cast("long").alias(c) for c, x in also.items()))
    return slim.mapInArrow(count, "doc_id long, source string, lang string, n_tokens long" + "".join(f", {c} long" for c in also)).withColumn("version", F.lit(version))


def inserts(counted: DataFrame) -> DataFrame:
    return counted.withColumn("sign", F.lit(1))


def deletes(counted: DataFrame) -> DataFrame:
    return counted.withColumn("sign", F.lit(-1))


def revisions(old: DataFrame, new: DataFrame) -> DataFrame:
    return deletes(old).unionByName(inserts(new))


def sums(signed: DataFrame) -> DataFrame:
    """Additive sums of a batch; partial sums come before the shuffle, so a hot source is no burden."""
    return signed.groupBy(*KEYS).agg(F.sum("sign").alias("n_docs"), F.sum(F.col("sign") * F.col("n_tokens")).alias("n_tokens"))


class TokenRollup:
    """Committed batches under ``path``; one Parquet folder for each batch id. Any file system Spark reads will do."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path.rstrip("/")

    def _fs(self, path: str):
        jvm = self.spark._jvm
        p = jvm.org.apache.hadoop.fs.Path(path)
        return p.getFileSystem(self.spark._jsc.hadoopConfiguration()), p

    def committed(self, batch: str) -> bool:
        fs, p = self._fs(f"{self.path}/batch={batch}/_SUCCESS")
        return fs.exists(p)

    def commit(self, batch: str, signed: DataFrame) -> bool:
        """True if the batch was applied now, False if it had been. A half-written batch (no success mark) is written anew."""
        if self.committed(batch):
            return False
        sums(signed).write.mode("overwrite").parquet(f"{self.path}/batch={batch}")
        return True

    def batches(self) -> list[str]:
        fs, p = self._fs(self.path)
        names = [s.getPath().getName() for s in fs.listStatus(p)] if fs.exists(p) else []
        return sorted(n.removeprefix("batch=") for n in names if n.startswith("batch=") and self.committed(n.removeprefix("batch=")))

    def totals(self) -> DataFrame:
        """Rows whose documents and tokens are both back at zero are left out. Nothing committed: an empty frame."""
        schema = "source string, lang string, version string, n_docs long, n_tokens long"
        paths = [f"{self.path}/batch={b}" for b in self.batches()]
        rows = self.spark.read.schema(schema).parquet(*paths) if paths else self.spark.createDataFrame([], schema)
        return rows.groupBy(*KEYS).agg(F.sum("n_docs").alias("n_docs"), F.sum("n_tokens").alias("n_tokens")).where("n_docs <> 0 OR n_tokens <> 0")


DOCUMENTS_SQL = "SELECT source, lang, count(*)::BIGINT AS n_docs FROM documents GROUP BY source, lang"
