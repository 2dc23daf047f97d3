"""Mixing sources to target weights along a time-varying curriculum, with DataFrame functions only."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from blocktrail.llm.common import WORD, materialise

#: Weights by the rank of the source, repeating, and for each its relative weight over equal phases of the training.
WEIGHTS = (5, 2, 1)
SCHEDULES = ((3.0, 2.0, 1.0), (1.0, 2.0, 1.0), (1.0, 2.0, 3.0))
ROWS_A_BUCKET = 100_000


def targets(sources: DataFrame, weights: tuple[int, ...] = WEIGHTS, share: float = 1.5, epochs: int = 2) -> DataFrame:
    """sources(skey, source, source_size) with rank, weight and target: share times all words by weight; nobody over
    epochs times its own size, the excess shared again by weight. Filling sources by rising epochs * size / weight, the
    common level is the largest one met on the way, so one pass over the (few) sources replaces the rounds."""
    by_name = Window.orderBy(F.asc_nulls_last("source"))
    ranked = sources.withColumn("rank", F.row_number().over(by_name) - 1).withColumn("weight", F.get(F.array(*map(F.lit, weights)), (F.col("rank") % len(weights)).cast("int")).cast("bigint"))
    ranked = ranked.withColumn("cap", F.col("source_size") * epochs)
    filling = Window.orderBy(F.col("cap").cast("double") / F.col("weight"), "rank")
    all_of = Window.partitionBy()
    level = (F.sum("source_size").over(all_of).cast("double") * share - F.coalesce(F.sum("cap").over(filling.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).cast("double")) / F.sum("weight").over(filling.rowsBetween(0, Window.unboundedFollowing)).cast("double")
    out = ranked.withColumn("level", level).withColumn("level", F.max("level").over(all_of))
    return out.withColumn("target", F.least(F.col("cap").cast("double"), F.col("weight").cast("double") * F.col("level"))).drop("level", "cap")


def training_time(share_done: Column, rank: Column, schedules: tuple[tuple[float, ...], ...] = SCHEDULES) -> Column:
    """When (0 to 1) a source has been asked for that share of its words: the integral of its weight schedule, inverted."""
    phases = len(schedules[0])
    edges = []
    for s in schedules:
        edges.append([sum(s[:p]) / sum(s) for p in range(phases + 1)])
    mine = F.get(F.array(*[F.array(*map(F.lit, e)) for e in edges]), (rank % len(schedules)).cast("int"))
    at = F.least(F.size(F.filter(mine, lambda e: e <= share_done)) - 1, F.lit(phases - 1))
    low, high = F.get(mine, at), F.get(mine, at + 1)
    return (at + (share_done - low) / (high - low)) / phases


def curriculum_mix(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", weights: tuple[int, ...] = WEIGHTS, share: float = 1.5, epochs: int = 2, whole: bool = False, schedules: tuple[tuple[float, ...], ...] = SCHEDULES) -> DataFrame:
    """(id, source, size, source_size, target, taken, copies, position, positions), range-sorted by position.

    A source's documents form an endless stream, ordered by the MD5 of the id and repeated at most epochs times; it is
    read until the source's target is met. The last document is cut at the target's word, or with whole=True left out
    if less than half of it fits, so taken is size times copies. positions has, for each copy in turn, the training time
    (0 to 1) at which the schedule has asked for all words of the stream before that copy; position is the first of them,
    null if nothing is taken. Null texts have size 0, a
    null source is a source of its own (last), rows that repeat an id are documents of their own, and an empty table
    gives no rows. Prefix sums run over buckets of the MD5 first and inside one bucket of one source then, so the
    largest source spreads like any other.
    """
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    key = F.md5(F.coalesce(F.col(id_col).cast("string"), F.lit("")))
    rows = docs.select(F.col(id_col).cast("bigint").alias("id"), F.col(source_col).cast("string").alias("source"), F.regexp_count(text, F.lit(WORD)).cast("bigint").alias("size"), F.substring(key, 1, 16).alias("turn"))
    rows = materialise(rows.withColumn("skey", F.coalesce(F.concat(F.lit("s"), "source"), F.lit("n"))), "sizes")
    bits = min(24, max(8, math.ceil(math.log2(max(1, rows.count()) / ROWS_A_BUCKET))))  # only spreads the work
    rows = rows.withColumn("bucket", F.expr(f"shiftright(cast(conv(substring(turn, 1, 6), 16, 10) as bigint), {24 - bits})"))
    buckets = rows.groupBy("skey", "bucket").agg(F.first("source").alias("source"), F.sum("size").alias("bucket_size"))
    sums = targets(buckets.groupBy("skey").agg(F.first("source").alias("source"), F.sum("bucket_size").alias("source_size")), weights, share, epochs)
    earlier = Window.partitionBy("skey").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    buckets = buckets.withColumn("bucket_start", F.coalesce(F.sum("bucket_size").over(earlier), F.lit(0))).drop("source", "bucket_size").join(sums.drop("source"), "skey")
    inside = Window.partitionBy("skey", "bucket").orderBy("turn", "id", "size").rowsBetween(Window.unboundedPreceding, -1)
    placed = rows.withColumn("start", F.coalesce(F.sum("size").over(inside), F.lit(0))).join(buckets, ["skey", "bucket"])
    placed = placed.withColumn("start", F.col("start") + F.col("bucket_start")).withColumn("goal", F.round("target").cast("bigint"))
    asked = [F.col("goal") - F.col("start") - F.col("source_size") * e for e in range(epochs)]
    zero = F.lit(0).cast("bigint")
    copies = sum((F.when(a > 0, 1).otherwise(0) if not whole else F.when((a * 2 >= F.col("size")) & (a > 0), 1).otherwise(0) for a in asked), F.lit(0))
    taken = F.col("size") * copies if whole else sum((F.least(F.col("size"), F.greatest(a, zero)) for a in asked), zero)
    read = [F.least((F.col("start") + F.col("source_size") * e) / F.greatest(F.col("goal"), F.lit(1)), F.lit(1.0)) for e in range(epochs)]
    times = F.array(*[training_time(done, F.col("rank"), schedules) for done in read])
    out = placed.withColumn("copies", copies.cast("int")).withColumn("taken", taken.cast("bigint")).withColumn("positions", F.slice(times, F.lit(1), F.col("copies")))
    out = out.withColumn("position", F.get("positions", F.lit(0)))
    return out.select("id", "source", "size", "source_size", "target", "taken", "copies", "position", "positions").repartitionByRange("position", "id").sortWithinPartitions("position", "id")


def mix_digest(docs: DataFrame) -> DataFrame:
    """The contract's columns, and the training position of each copy (null where it is not taken)."""
    places = [F.get("positions", F.lit(e)).alias(n) for e, n in enumerate(("position", "second_position"))]
    return curriculum_mix(docs).select(F.col("id").alias("doc_id"), "size", "source_size", "target", "taken", *places)


def _edges_sql(schedules: tuple[tuple[float, ...], ...] = SCHEDULES) -> str:
    """The schedules' integrals at the phase ends, as a DuckDB list of lists by rank."""
    return "[" + ", ".join("[" + ", ".join(f"{sum(s[:p])!r}e0 / {sum(s)!r}e0" for p in range(len(s) + 1)) + "]" for s in schedules) + "]"


def _time_sql(done: str) -> str:
    """training_time of a share that is done, for a row with `edges`."""
    phases = len(SCHEDULES[0])
    return f"(at_ + ({done} - edges[at_ + 1]) / (edges[at_ + 2] - edges[at_ + 1])) / {phases}e0"


#: DuckDB: the same targets, the same stream order with one window per source, and the schedules' integrals inverted.
MIX_SQL = r"""
WITH rows_ AS (
  SELECT doc_id, source, CAST(len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS BIGINT) AS size,
         substr(md5(coalesce(CAST(doc_id AS VARCHAR), '')), 1, 16) AS turn
  FROM documents),
sums AS (
  SELECT source, CAST(sum(size) AS BIGINT) AS source_size,
         row_number() OVER (ORDER BY source ASC NULLS LAST) - 1 AS rank
  FROM rows_ GROUP BY source),
weighed AS (
  SELECT *, CASE rank % 3 WHEN 0 THEN 5 WHEN 1 THEN 2 ELSE 1 END AS weight, source_size * 2 AS cap FROM sums),
levels AS (
  SELECT *, (CAST(sum(source_size) OVER () AS DOUBLE) * 1.5
    - CAST(coalesce(sum(cap) OVER (ORDER BY CAST(cap AS DOUBLE) / weight, rank ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS DOUBLE))
    / CAST(sum(weight) OVER (ORDER BY CAST(cap AS DOUBLE) / weight, rank ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS DOUBLE) AS level
  FROM weighed),
goals AS (
  SELECT source, source_size, EDGES[CAST(rank % PERIOD AS INTEGER) + 1] AS edges, least(CAST(cap AS DOUBLE), CAST(weight AS DOUBLE) * max(level) OVER ()) AS target FROM levels),
placed AS (
  SELECT r.doc_id, r.size, g.source_size, g.target, g.edges, CAST(round(g.target) AS BIGINT) AS goal,
         CAST(coalesce(sum(r.size) OVER (PARTITION BY r.source ORDER BY r.turn, r.doc_id, r.size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS start
  FROM rows_ r JOIN goals g ON r.source IS NOT DISTINCT FROM g.source),
read_ AS (
  SELECT *, least(CAST(start AS DOUBLE) / CAST(greatest(goal, 1) AS DOUBLE), 1e0) AS done1,
         least(CAST(start + source_size AS DOUBLE) / CAST(greatest(goal, 1) AS DOUBLE), 1e0) AS done2,
         CAST(goal - start > 0 AS INTEGER) + CAST(goal - start - source_size > 0 AS INTEGER) AS copies
  FROM placed),
timed AS (
  SELECT * EXCLUDE at_, at_ AS at1, TIME1 AS time1 FROM (SELECT *, least(len(list_filter(edges, lambda e: e <= done1)) - 1, LAST_PHASE) AS at_ FROM read_)),
twice AS (
  SELECT *, TIME2 AS time2 FROM (SELECT *, least(len(list_filter(edges, lambda e: e <= done2)) - 1, LAST_PHASE) AS at_ FROM timed))
SELECT doc_id, size, source_size, target,
       CAST(least(size, greatest(goal - start, 0)) + least(size, greatest(goal - start - source_size, 0)) AS BIGINT) AS taken,
       CASE WHEN copies >= 1 THEN time1 END AS position, CASE WHEN copies >= 2 THEN time2 END AS second_position
FROM twice
""".replace("EDGES", _edges_sql()).replace("PERIOD", str(len(SCHEDULES))).replace("LAST_PHASE", str(len(SCHEDULES[0]) - 1)).replace("TIME1", _time_sql("done1")).replace("TIME2", _time_sql("done2"))
