"""Distinct counts of users, past the size up to which an HLL sketch is exact, and on odd numbers."""

import pytest
from pyspark.sql import functions as F

from blocktrail import surface, workloads
from blocktrail.measures import count_bitmaps, id_bitmaps

USERS = 40_000
assert surface


@pytest.fixture(scope="module")
def crowd(spark, tmp_path_factory):
    folder = tmp_path_factory.mktemp("crowd")
    rows = spark.range(2 * USERS + 2).select(
        F.col("id").alias("event_id"), F.expr("timestamp_ntz'2024-01-01 00:00:00'").alias("ts"), F.when(F.col("id") < 2 * USERS, F.col("id") % USERS).alias("user_id"),
        F.when(F.col("id") < 2 * USERS, "click").otherwise("none").alias("event_type"), F.lit(1.0).alias("value"), F.lit("{}").alias("props"),
    )
    rows.write.parquet(str(folder / "events.parquet"))
    return str(folder)


@pytest.mark.parametrize(("name", "column"), [("sketch_distinct_users", "approx"), ("sketch_merge_users", "users")])
def test_many_users(spark, crowd, name, column):
    got = {r.event_type: r[column] for r in workloads.QUERIES[name](spark, crowd).collect()}
    assert got == {"click": USERS, "none": 0}


def test_numbers_of_either_sign(spark):
    numbers = [0, 1, -1, 32767, 32768, 32769, -32767, -32768, -32769, 2**63 - 1, 1 - 2**63, -(2**63), None, 1, 0]
    rows = spark.createDataFrame([("a", n) for n in numbers], "g string, n bigint").repartition(3)
    got = count_bitmaps(id_bitmaps(rows, ["g"], "n"), ["g"], "n").first()
    assert got.n == len({n for n in numbers if n is not None})
