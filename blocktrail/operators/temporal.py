"""Joins in time that Spark has no operator for: as-of, interval, and range look-ups, by equi-keys and buckets."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def asof_join(left: DataFrame, right: DataFrame, by: str, ts: str, carry: list[str], prefix: str = "last_", order: str | None = None) -> DataFrame:
    """Each left row with the last right row of its key at or before its time (null if none).

    Both sides go through one exchange on the key and one sort; a right row at the same time counts as before.
    """
    tagged_left = left.withColumn("side", F.lit(1)).withColumns({f"{prefix}{c}": F.lit(None).cast(right.schema[c].dataType) for c in carry})
    tagged_right = right.select(by, ts, *[F.col(c).alias(f"{prefix}{c}") for c in carry]).withColumn("side", F.lit(0))
    both = tagged_left.unionByName(tagged_right, allowMissingColumns=True)
    window = Window.partitionBy(by).orderBy(ts, "side", *([order] if order else [])).rowsBetween(Window.unboundedPreceding, 0)
    carried = {f"{prefix}{c}": F.last(f"{prefix}{c}", ignorenulls=True).over(window) for c in carry}
    return both.withColumns(carried).where("side = 1").drop("side").select(*left.columns, *carried)


def interval_join(left: DataFrame, right: DataFrame, by: str, ts: str, seconds: int, right_cols: dict[str, str]) -> DataFrame:
    """Pairs of equal key whose times are at most `seconds` apart. Time is cut into buckets of that width; a left row
    visits three of them, so the join is an equi-join on (key, bucket) with a residual."""
    width = seconds * 1_000_000
    micros = lambda c: F.unix_micros(F.col(c).cast("timestamp"))
    near = right.select(by, F.floor(micros(ts) / width).alias("bucket"), micros(ts).alias("right_at"), *[F.col(c).alias(a) for c, a in right_cols.items()])
    wide = left.withColumn("left_at", micros(ts)).withColumn("bucket", F.explode(F.array(*[F.floor(micros(ts) / width) + d for d in (-1, 0, 1)])))
    return wide.join(near, [by, "bucket"]).where(F.abs(F.col("left_at") - F.col("right_at")) <= width).drop("bucket", "left_at", "right_at")


def last_before(points: DataFrame, at: str, log: DataFrame, committed: str, seq: str) -> DataFrame:
    """For each point in time the last log entry committed at or before it. Both sides become hour buckets; the last
    entry of every earlier hour comes from a running maximum over hours, not from a comparison of all pairs."""
    hour = lambda c: F.floor(F.unix_micros(F.col(c).cast("timestamp")) / 3_600_000_000)
    entries = log.select(F.col(committed).alias("c"), F.col(seq).alias("s"), hour(committed).alias("h"))
    asked = points.withColumn("h", hour(at))
    inside = asked.join(entries, "h", "left").where((F.col("c") <= F.col(at)) | F.col("c").isNull()).groupBy(*points.columns).agg(F.max("s").alias("in_hour"))
    hours = entries.groupBy("h").agg(F.max("s").alias("top"))
    both = hours.unionByName(asked.select("h").distinct().withColumn("top", F.lit(None).cast("bigint"))).groupBy("h").agg(F.max("top").alias("top"))
    # one row per hour of the log
    earlier = both.select("h", F.max("top").over(Window.orderBy("h").rowsBetween(Window.unboundedPreceding, -1)).alias("before"))
    out = asked.join(earlier, "h", "left").join(inside, points.columns, "left")
    return out.select(*points.columns, F.coalesce("in_hour", "before").alias(seq))
