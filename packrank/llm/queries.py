"""The ten operators and the pipeline over whole tables."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import linededup, mixing, mtree, pieces, pii, quality, rollups, sharding, simhash, substrings
from .common import durable, shared_dir, table


def op1_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Size, source size, target, words taken and shards of each document in the mix. Awkward rows are dealt with as the operator says."""
    return mixing.report(table(spark, sf_dir, "documents"))


def op2_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Slot and shard of each document. Awkward rows are dealt with as the operator says."""
    return sharding.place(table(spark, sf_dir, "documents").select("doc_id", "text")).select("doc_id", "slot", "shard")


def op3_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Lines and runs removed from each text, and a hash of what stays. Awkward rows are dealt with as the operator says."""
    d = linededup.drop_repeated_runs(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return d.select("doc_id", "n_removed", "n_runs", F.sha2(F.coalesce("text", F.lit("")), 256).alias("kept_sha256"))


def op4_top_inner(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each queried vector's five best others by integer inner product. Awkward rows are dealt with as the operator says."""
    v = durable(mtree.integer_vectors(table(spark, sf_dir, "embeddings")))
    return mtree.top_inner(v, v.where("vec_id % 50 = 0"), 5)


def op5_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Counts and spans of personal data in each text. Awkward rows are dealt with as the operator says."""
    return pii.report(table(spark, sf_dir, "documents"))


def op6_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fingerprint and component of each document. Awkward rows are dealt with as the operator says."""
    return simhash.components(table(spark, sf_dir, "documents"))


def op7_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two sampled segmentations of each text: length, hash of the ids, log probability, perturbed score, inclusion probability, round trip. Awkward rows are dealt with as the operator says."""
    return pieces.encode_samples(table(spark, sf_dir, "documents"), k=2, with_ids=False)


def op8_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Measures, votes and verdict of each document. Awkward rows are dealt with as the operator says."""
    return quality.score_quality(table(spark, sf_dir, "documents"))


def op9_substrings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bytes and spans removed from each text, and a hash of what stays. Awkward rows are dealt with as the operator says."""
    return substrings.removal_report(table(spark, sf_dir, "documents"))


def op10_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Totals of all documents, reached through every kind of batch: a quarter is first inserted with an estimate (a token for four characters) and revised to its count, a quarter
    is inserted once too often and deleted again, and one batch is sent twice."""
    return _token_book(spark, sf_dir).totals()


def rollup_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The documents' side of the same totals, which SQL can count."""
    return _token_book(spark, sf_dir).totals().select("source", "lang", "n_docs")


def _token_book(spark: SparkSession, sf_dir: str) -> rollups.TokenRollup:
    counted = durable(rollups.with_tokens(table(spark, sf_dir, "documents"), also={"estimate": F.floor((F.length("text") + 3) / 4)}))
    book = rollups.TokenRollup(spark, f"{shared_dir(spark)}/rollup-{uuid.uuid4().hex}")
    part = F.coalesce(F.pmod(F.xxhash64("doc_id"), F.lit(4)), F.lit(0))
    quarter = [counted.where(part == i) for i in range(4)]
    rough = quarter[0].withColumn("n_tokens", F.col("estimate"))
    book.commit("load-0", rollups.inserts(rough))
    for i in (1, 2, 3):
        book.commit(f"load-{i}", rollups.inserts(quarter[i]))
    book.commit("load-1", rollups.inserts(quarter[1]))
    book.commit("again-2", rollups.inserts(quarter[2]))
    book.commit("withdraw-2", rollups.deletes(quarter[2]))
    book.commit("revise-0", rollups.revisions(rough, quarter[0]))
    return book


def mixing_taken(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What op1 returns without the shards of the copies, which SQL cannot draw."""
    return mixing.report(table(spark, sf_dir, "documents")).drop("shards")


def quality_measures(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What op8 returns without the estimated verdict."""
    return quality.score_quality(table(spark, sf_dir, "documents")).drop("kept", "votes", "p_good")


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The five stages of corpus_pipeline.py over all documents."""
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict:
    ops = (op1_mixing, op2_sharding, op3_line_dedup, op4_top_inner, op5_pii, op6_simhash, op7_sentencepiece, op8_quality, op9_substrings, op10_token_counts, pipeline)
    return {f.__name__: f for f in (*ops, mixing_taken, quality_measures, rollup_documents)}


def oracle_sql() -> dict[str, str]:
    return {"op2_sharding": sharding.oracle(), "op3_line_dedup": linededup.OP3_SQL, "op4_top_inner": mtree.OP4_SQL, "mixing_taken": mixing.OP1_SQL, "quality_measures": quality.MEASURES_SQL, "rollup_documents": rollups.DOCUMENTS_SQL}
