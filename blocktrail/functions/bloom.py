"""Bloom words per index node, as plain aggregates: 64-bit words, k positions per key."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from blocktrail.functions.hashing import xx64, xx64_int

WORDS, HASHES = 64, 4


def positions(key: Column, words: int = WORDS, hashes: int = HASHES) -> Column:
    return F.array(*[F.pmod(F.xxhash64(F.lit(1000 + i), key), F.lit(words * 64)) for i in range(hashes)])


def positions_of(key: str, words: int = WORDS, hashes: int = HASHES) -> list[int]:
    """The same for a literal on the driver."""
    found = (xx64(key.encode(), xx64_int(1000 + i, 42)) for i in range(hashes))
    return [((n - (1 << 64)) if n >> 63 else n) % (words * 64) for n in found]


def node_blooms(entries: DataFrame, words: int = WORDS, hashes: int = HASHES) -> DataFrame:
    """(node_id, word, bits) over the keys of each node; an all-zero word has no row."""
    bits = entries.select("node_id", F.explode(positions(F.col("key"), words, hashes)).alias("at"))
    return bits.select("node_id", F.floor(F.col("at") / 64).cast("int").alias("word"), F.expr("shiftleft(1L, cast(at % 64 as int))").alias("bit")).groupBy("node_id", "word").agg(F.bit_or("bit").alias("bits"))


def may_hold(candidates: DataFrame, blooms: DataFrame, key: str = "key", words: int = WORDS, hashes: int = HASHES) -> DataFrame:
    """Rows of candidates(node_id, key, ...) whose node may hold the key: every position must be set."""
    marked = candidates.withColumn("cand", F.xxhash64(*candidates.columns))
    probe = marked.select("cand", "node_id", F.explode(F.array_distinct(positions(F.col(key), words, hashes))).alias("at")).select("cand", "node_id", F.floor(F.col("at") / 64).cast("int").alias("word"), F.expr("shiftleft(1L, cast(at % 64 as int))").alias("bit"))
    missed = probe.join(blooms, ["node_id", "word"], "left").where(F.coalesce(F.col("bits"), F.lit(0)).bitwiseAND(F.col("bit")) == 0).select("cand").distinct()
    return marked.join(missed, "cand", "left_anti").drop("cand")
