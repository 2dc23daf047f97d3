"""Erasing a person's data: resolve requests to streams, blocks and rows, then rewrite without them."""

from __future__ import annotations

import hashlib

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blocktrail.feeds import FeedColumn, feeds_containing
from blocktrail.operators.lookup import rows_of


def resolve(feed_index: DataFrame, columns: list[FeedColumn], values: list) -> DataFrame:
    """(feed, n, blocks): the global index names streams, each one's exact index its blocks, and those its rows."""
    return feeds_containing(feed_index, columns, values)


def without(rows: DataFrame, gone: DataFrame, column: str) -> DataFrame:
    """rows without those whose column is in gone; rows without the attribute stay."""
    return rows.join(gone.select(column).distinct(), column, "left_anti")


def erase(feed, requests: DataFrame, column: str, fail_at: str | None = None) -> dict:
    """Rewrite the blocks of a stored feed that hold a requested value: new blocks without those rows replace the old ones
    in one step, and the index takes the change in. All requests probe the index in one walk; a column without an index
    is scanned. The request is named by the blocks it touches, so after a crash a second call goes on with the first; one
    after that finds nothing to do. vacuum then removes the data for good."""
    table = feed.table()
    requests = requests.select(F.col(column).cast(table.blocks.schema[column].dataType).alias(column)).distinct()
    if column in table.kinds and table.index is not None:
        rows = rows_of(table, requests, column, column)
    else:
        rows = table.blocks.join(requests, column, "left_semi")
    touched = feed.spark.read.parquet(feed._note("touched", rows.groupBy(F.col("_seq").alias("seq")).agg(F.count("*").alias("n"))))
    told = touched.agg(F.count("*").alias("blocks"), F.sum("n").alias("rows"), F.sum(F.xxhash64("seq", "n").cast("decimal(38,0)")).alias("sum")).first()
    if not told.blocks:
        return {"blocks": 0, "rows": 0}
    old = table.fetch(touched.select("seq"), F.lit(True))
    request = hashlib.md5(f"{column}/{told.blocks}/{told.rows}/{told['sum']}".encode()).hexdigest()
    feed.replace_blocks(touched, without(old, requests, column), request, fail_at=fail_at)
    return {"blocks": told.blocks, "rows": told.rows}
