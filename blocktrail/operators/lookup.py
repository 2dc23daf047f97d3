"""Batched probes from a DataFrame, and answers that show their work."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blocktrail.functions.keys import encode_column
from blocktrail.operators.scan import MOST_HITS, PUSHED_KEYS, frontier_scan, needle_walk
from blocktrail.plans.access import BlockTable


def probes_from(df: DataFrame, values: str, column: str, table: BlockTable) -> DataFrame:
    """(probe_id, column, key) of a column of values, cast to the searched column's type."""
    cast = F.col(values).cast(table.kinds[column])
    keys = df.select(encode_column(cast, table.kinds[column]).alias("key")).where("key is not null").distinct()
    return keys.select(F.xxhash64("key").alias("probe_id"), F.lit(column).alias("column"), "key")


#: Share of a column's keys from which probes read the leaf level at once: upper levels would exclude little, and every
#: level of a walk moves the probes again.
LEAF_SWITCH_AT = 0.1


def blocks_of(table: BlockTable, df: DataFrame, values: str, column: str) -> DataFrame:
    """(key, seq) candidates of all values at once, by the cheapest of three walks, chosen by an approximate count of the
    values against the column's sketch: few are walked from the driver with their keys in the reader, those of a large part
    of the column go straight to the leaves, and what lies between descends from the frontier."""
    probes = probes_from(df, values, column, table)
    encoded = encode_column(F.col(values).cast(table.kinds[column]), table.kinds[column])
    asked = df.agg(F.approx_count_distinct(encoded).alias("n")).first().n
    if asked <= PUSHED_KEYS:
        rows = [(i, column, r.key) for i, r in enumerate(probes.select("key").limit(PUSHED_KEYS + 1).collect())]
        walk = needle_walk(table.index, rows) if len(rows) <= PUSHED_KEYS else None
        if walk is not None and len(walk.found) <= MOST_HITS:
            return table.spark.createDataFrame([(k, s) for _, _, k, s in walk.found], "key string, seq bigint")
    known = table.index.stats().get(column)
    wide = known is not None and asked >= LEAF_SWITCH_AT * known.keys
    return frontier_scan(table.index, probes, columns=[column], stop_level=1 if wide else None).select("key", "seq")


def rows_of(table: BlockTable, df: DataFrame, values: str, column: str) -> DataFrame:
    """All committed rows of the given values: candidate blocks and the log's tail, then the exact key by a semi join."""
    wanted = df.select(F.col(values).cast(table.kinds[column]).alias(column)).distinct()
    candidates = blocks_of(table, df, values, column).select("seq")
    if not table.covered():
        candidates = candidates.unionByName(table.tail().select("seq"))
    return table.fetch(candidates, F.col(column).isNotNull()).join(wanted, column, "left_semi")
