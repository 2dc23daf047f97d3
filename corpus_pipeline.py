"""A training corpus from raw documents: five stages, each an operator of blocktrail.llm over all rows before it."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from blocktrail.llm.common import scratch_scope, table
from blocktrail.llm.decontaminate import drop_contaminated
from blocktrail.llm.hilbert import hilbert_shards
from blocktrail.llm.mixing import curriculum_mix
from blocktrail.llm.near_copies import drop_copies
from blocktrail.llm.quality_rules import keep_good, train

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")
SHARDS = 24


def _columns(docs: DataFrame) -> DataFrame:
    return docs.select(*COLUMNS)


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rejects what fails the base rules or the calibrated model, which is fitted on labelled rows of these documents."""
    return _columns(keep_good(_columns(docs), train(docs, table(spark, sf_dir, "labels"))))


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps the smallest id of each group of near copies (five-word shingles, similarity 0.8)."""
    return _columns(drop_copies(_columns(docs)))


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rejects documents that hold a benchmark item."""
    return _columns(drop_contaminated(_columns(docs), table(spark, sf_dir, "benchmark")))


def mixing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Repeats or leaves out whole documents so that sources meet their target weights; the copies of each part lie in training
    order, and parts are dealt by id, so readers of all parts see the mixture of each time together."""
    plan = curriculum_mix(docs, whole=True).where("copies > 0").groupBy("id").agg(F.max(F.struct("copies", "positions")).alias("most"))
    taken = _columns(docs).join(plan.hint("merge"), F.col("doc_id").eqNullSafe(F.col("id")))
    copies = taken.select(*COLUMNS, F.explode("most.positions").alias("position"))
    return _columns(copies.sortWithinPartitions("position", "doc_id"))


def sharding(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lays rows out along a Hilbert curve over source, language and size, in runs of equal counts."""
    size = F.octet_length(F.coalesce(F.col("text").cast("string"), F.lit(""))).cast("bigint")
    return hilbert_shards(_columns(docs), SHARDS, size, [F.col("doc_id")])


STAGES = [("quality rules", quality_rules), ("near-duplicates", near_dedup), ("decontamination", decontamination), ("mixing", mixing), ("sharding", sharding)]

#: Fingerprints, trained models and MinHash are out of SQL's reach; tests/llm checks every stage against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents; each result is written to the shared folder and read again, and what a stage wrote
    aside goes once its result stands."""
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        with scratch_scope(spark) as keep:
            docs = keep(stage(spark, docs, sf_dir), name.replace(" ", "-"))
    return STAGES[-1][1](spark, docs, sf_dir)
