"""SimHash near-duplicates by multi-index hashing.

A fingerprint has two segments, and a table for each holds every distinct fingerprint under (segment number, segment
value). Two fingerprints within the radius differ by at most half of it in one segment, so each one enumerates the small
Hamming ball round its own value in either segment, fetches what the tables hold there, and verifies the complete
distance. Equal fingerprints are folded into one before.

A table cell may be large (many near copies agree in one half). In cells of over HOT entries the other segment joins the
key: entries are filed under each value of the ball round their other half, and a visitor that has spent d of the distance
asks for the values of the ball that is left. Such a cell holds no more fingerprints than two balls have values, so no
cell is ever large, and no link is lost.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blocktrail.llm.common import arrow_map, materialise, utf8
from blocktrail.llm.components import components

SEED = 42
BITS = 64
#: Entries of a table cell up to which visitors are compared with each of them.
HOT = 64
#: Tasks over which the rows of one fingerprint meet its component.
SALTS = 8


def shingles(words: list[bytes], width: int) -> list[bytes]:
    """Word shingles with repeats; a shorter text is one shingle, no words give none."""
    if len(words) < width:
        return [b" ".join(words)] if words else []
    return [b" ".join(w) for w in zip(*(words[i:] for i in range(width)))]


def hashes(found: list[bytes]) -> np.ndarray:
    """XXH64 of each, as rows of 8 big-endian bytes."""
    digest = xxhash.xxh64_digest
    return np.frombuffer(b"".join([digest(s, SEED) for s in found]), dtype=np.uint8).reshape(-1, 8)


def fold(digests: np.ndarray) -> int:
    """Signed 64-bit fingerprint: a bit is set if it is in over half the digests."""
    if not len(digests):
        return 0
    ones = np.zeros(BITS, dtype=np.int64)
    for at in range(0, len(digests), 1 << 15):
        ones += np.unpackbits(digests[at : at + (1 << 15)], axis=1).sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * ones > len(digests)).tobytes(), "big", signed=True)


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 3) -> DataFrame:
    """(id, fp bigint): the fingerprint of each whole text, A-Z lower-cased. Null texts count as empty: fp 0."""

    def rows(batch: pa.RecordBatch) -> dict:
        return {"id": batch.column(0), "fp": [fold(hashes(shingles(t.lower().split(), width))) for t in batch.column(1).to_pylist()]}

    return arrow_map(docs.select(F.col(id_col).cast("bigint").alias("id"), utf8(text_col).alias("t")), rows, "id bigint, fp bigint")


def ball(radius: int, width: int) -> list[int]:
    """Masks of at most `radius` flipped bits in a segment of that width, fewer flips first."""
    return [sum(1 << b for b in bits) for n in range(radius + 1) for bits in combinations(range(width), n)]


def _spread(df: DataFrame, *by) -> DataFrame:
    """Rows that are about to become many, dealt out to a number of tasks that is not folded down to the small input."""
    return df.repartition(int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")), *by)


def _masks(radius: int):
    return F.array(*[F.lit(m).cast("bigint") for m in ball(radius, BITS // 2)])


def links(prints: DataFrame, radius: int = 2) -> DataFrame:
    """(u, v), u > v: all pairs of prints(fp), which are distinct, that differ in at most `radius` bits, except that in a
    crowded cell a star stands for all pairs of a small ball; components are those of all pairs."""
    if radius % 2 or radius < 0:
        raise ValueError("radius must be even: a ball of half of it in either segment")
    half, width = radius // 2, BITS // 2
    low = (1 << width) - 1
    # by a hash, as Spark drops a second exchange by fp itself
    prints = _spread(prints.select("fp"), F.xxhash64("fp"))
    parts = F.array(*[F.struct(F.lit(s).alias("seg"), own.alias("own"), other.alias("other")) for s, own, other in ((0, F.shiftrightunsigned("fp", width), F.col("fp").bitwiseAND(F.lit(low))), (1, F.col("fp").bitwiseAND(F.lit(low)), F.shiftrightunsigned("fp", width)))])
    filed = prints.select("fp", F.explode(parts).alias("p")).select("p.seg", F.col("p.own").alias("own"), F.col("p.other").alias("other"), "fp")
    # cells of the tables that are crowded: at most one row for HOT entries
    hot = materialise(filed.groupBy("seg", "own").agg(F.count("*").alias("n")).where(F.col("n") > HOT).select("seg", "own"), "hot-cells")
    own_hot = hot.withColumn("crowded", F.lit(True))
    filed = filed.join(own_hot, ["seg", "own"], "left").withColumn("crowded", F.coalesce("crowded", F.lit(False)))
    visits = filed.select("seg", "fp", "other", F.col("crowded").alias("from_crowd"), F.col("own").alias("home"), F.explode(_masks(half)).alias("mask"))
    visits = visits.select("seg", "fp", "other", "from_crowd", F.col("home").bitwiseXOR(F.col("mask")).alias("own"), F.bit_count("mask").alias("spent"))
    near = F.bit_count(F.col("fp").bitwiseXOR(F.col("found"))) <= radius
    # cells that are not crowded: fetch and verify. A crowd does not visit them; they visit the crowd, below.
    table = filed.where("not crowded").select("seg", "own", F.col("fp").alias("found"))
    # a table cell is small, so the hash side is a part's share of two rows a fingerprint
    plain = visits.where("not from_crowd").join(table.hint("shuffle_hash"), ["seg", "own"]).where((F.col("fp") > F.col("found")) & near).select(F.col("fp").alias("u"), F.col("found").alias("v"))
    # crowded cells: the other segment joins the key
    filing = filed.where("crowded").select("seg", "own", "fp", "other", F.explode(_masks(half)).alias("mask"))
    filing = filing.select("seg", "own", "fp", F.col("other").bitwiseXOR(F.col("mask")).alias("at"))
    guests = visits.where("spent > 0").join(hot, ["seg", "own"])
    left = F.filter(_masks(half), lambda m: F.bit_count(m) <= F.lit(half) - F.col("spent"))
    guests = guests.select("seg", "own", "fp", F.explode(F.transform(left, lambda m: F.col("other").bitwiseXOR(m))).alias("at"))
    cells = filing.unionByName(guests).groupBy("seg", "own", "at").agg(F.collect_set("fp").alias("fps")).where(F.size("fps") > 1)  # two balls of values at most
    stars = cells.select("fps", F.array_min("fps").alias("v")).select(F.explode("fps").alias("u"), "v")
    stars = stars.where("u <> v").where(F.bit_count(F.col("u").bitwiseXOR(F.col("v"))) <= radius)
    return plain.unionByName(stars).distinct()


def simhash_components(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 3, radius: int = 2) -> DataFrame:
    """(id, fp, component): component is the smallest id among all texts that links of at most radius differing bits
    reach, itself included. Every input row gives one row, repeated rows too; null texts count as empty, and empty
    texts (fp 0) link like any others; an empty table gives no rows. Extra input columns are ignored."""
    prints = materialise(fingerprints(docs, id_col, text_col, width), "prints")
    distinct = prints.groupBy("fp").agg(F.min("id").alias("first"))
    found = components(links(distinct.select("fp"), radius))
    named = distinct.join(found.withColumnRenamed("node", "fp"), "fp")
    lowest = named.groupBy("root").agg(F.min("first").alias("component"))
    linked = named.join(lowest, "root").select("fp", "component")
    by_print = distinct.join(linked, "fp", "left").select("fp", F.coalesce("component", "first").alias("component"))
    # a fingerprint may be that of a third of all rows: its rows are spread over SALTS tasks
    salted = by_print.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    return prints.withColumn("salt", F.pmod(F.xxhash64("id"), F.lit(SALTS)).cast("int")).join(salted, ["fp", "salt"]).select("id", "fp", "component")


def hex16(column: str):
    return F.lpad(F.lower(F.hex(F.col(column))), 16, "0")
