"""Line deduplication: explode lines into hashed keys, count documents per key, drop, reassemble by position."""

from __future__ import annotations

import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blocktrail.llm.common import arrow_map, materialise, utf8

#: Tasks over which the documents of one line key meet its count.
SALTS = 8
_STRIP = b" \t\n\x0b\x0c\r"


def _key(line: bytes, least: int) -> bytes | None:
    """128-bit hash of the normalised line; None if it has fewer than least code points."""
    line = line.strip(_STRIP).lower()
    if len(line) < least or (not line.isascii() and len(line.decode("utf-8", "replace")) < least):
        return None
    return xxhash.xxh3_128_digest(line)


def line_keys(docs: DataFrame, id_col: str, text_col: str, least: int) -> DataFrame:
    """(id, key): the distinct keys of each document, hashes only."""

    def rows(batch: pa.RecordBatch) -> dict:
        ids, keys = [], []
        for i, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
            own = {k for line in text.split(b"\n") if (k := _key(line, least))}
            ids += [i] * len(own)
            keys += own
        return {"id": ids, "key": keys}

    return arrow_map(docs.select(F.col(id_col).cast("bigint").alias("id"), utf8(text_col).alias("t")), rows, "id bigint, key binary")


def dedup_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", least: int = 10, most_docs: int = 1, keep_first: bool = True) -> DataFrame:
    """(id, kept string, n_lines, n_dropped): each whole text without the lines whose key over most_docs documents hold.

    With keep_first the smallest id that holds a key keeps its lines. A text splits at \\n; null or empty is one empty
    line; keys under least code points always stay. Rows that repeat an id count as one document and lose the same
    keys; a null id counts as no document and loses nothing; an empty table gives no rows; extra columns are ignored.
    Only (id, 128-bit key) pairs are counted, with map-side partial counts, so a line of every document is one small
    row per task; texts move once, to meet their drop lists.
    """
    keys = materialise(line_keys(docs, id_col, text_col, least), "lines")
    if most_docs == 1:  # two documents have a smallest and a largest id: no distinct count is needed
        common = keys.groupBy("key").agg(F.min("id").alias("low"), F.max("id").alias("high")).where("low < high")
    else:
        common = keys.distinct().groupBy("key").agg(F.min("id").alias("low"), F.count("id").alias("n")).where(f"n > {most_docs}")
    # a line of every document is one key of as many rows: they are spread over SALTS tasks
    salted = common.select("key", "low", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))).alias("salt"))
    hit = keys.withColumn("salt", F.pmod(F.xxhash64("id"), F.lit(SALTS)).cast("int")).join(salted, ["key", "salt"]).drop("salt")
    drops = (hit.where("id <> low") if keep_first else hit).groupBy("id").agg(F.collect_set("key").alias("drop"))
    texts = docs.select(F.col(id_col).cast("bigint").alias("id"), utf8(text_col).alias("t"))
    full = texts.join(drops, "id", "left").select("id", "t", F.coalesce(F.array_join(F.transform("drop", F.hex), ""), F.lit("")).alias("d"))

    def rows(batch: pa.RecordBatch) -> dict:
        kept, n_lines, n_dropped = [], [], []
        for text, told in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist()):
            lines, raw = text.split(b"\n"), bytes.fromhex(told)
            drop = {raw[i : i + 16] for i in range(0, len(raw), 16)}
            stay = [x for x in lines if _key(x, least) not in drop] if drop else lines
            kept.append(b"\n".join(stay))
            n_lines.append(len(lines))
            n_dropped.append(len(lines) - len(stay))
        return {"id": batch.column(0), "kept": kept, "n_lines": n_lines, "n_dropped": n_dropped}

    return arrow_map(full, rows, "id bigint, kept binary, n_lines bigint, n_dropped bigint").withColumn("kept", F.col("kept").cast("string"))


def line_digest(docs: DataFrame, **options) -> DataFrame:
    kept = dedup_lines(docs, **options)
    return kept.select(F.col("id").alias("doc_id"), "n_lines", "n_dropped", F.sha2(F.col("kept").cast("binary"), 256).alias("kept_sha256"))


#: DuckDB: the same rule on whole tables.
LINES_SQL = r"""
WITH lines AS (
  SELECT doc_id, pos, line, translate(trim(line, chr(32) || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS key
  FROM (SELECT doc_id, unnest(l) AS line, generate_subscripts(l, 1) AS pos
        FROM (SELECT doc_id, string_split(coalesce(text, ''), chr(10)) AS l FROM documents))),
common AS (
  SELECT key, min(doc_id) AS low FROM lines WHERE length(key) >= 10 GROUP BY key HAVING count(DISTINCT doc_id) >= 2),
marked AS (
  SELECT l.doc_id, l.pos, l.line, coalesce(l.doc_id <> c.low, false) AS dropped FROM lines l LEFT JOIN common c ON l.key = c.key)
SELECT doc_id, count(*) AS n_lines, CAST(coalesce(sum(CASE WHEN dropped THEN 1 ELSE 0 END), 0) AS BIGINT) AS n_dropped,
       sha256(coalesce(string_agg(CASE WHEN dropped THEN NULL ELSE line END, chr(10) ORDER BY pos), '')) AS kept_sha256
FROM marked GROUP BY doc_id
"""
