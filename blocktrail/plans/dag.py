"""The forest as a directed acyclic graph: nodes that have parents can fuse too, and a node may have several parents."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blocktrail.operators.node import fuse_entries, fuse_nodes
from blocktrail.plans.build import Index, _plan, rewritten


def _renamed(column: str, names: DataFrame, df: DataFrame, key: list[str]) -> DataFrame:
    """df with old node ids in an array column replaced by new ones, without repeats."""
    opened = df.select(*key, F.posexplode_outer(column).alias("pos", "old")).join(names.select(F.col("node_id").alias("old"), "new_id"), "old", "left")
    closed = opened.groupBy(*key).agg(F.array_sort(F.collect_set(F.coalesce("new_id", "old"))).alias("renamed"))
    return df.join(closed, key, "left").withColumn(column, F.col("renamed")).drop("renamed").select(*df.columns)


def fuse_with_parents(index: Index, policy, level: int) -> Index:
    """Fuse nodes of a level by a policy whether or not they have parents. Pointers to the inputs in the level above are
    rewritten to the result in the same generation, so no reader sees one without the other.

    Only the level and the one above are rewritten; all other entries are carried over. An array holds the children of one
    key in one node, which node sizes bound.
    """
    here = index.nodes.where(F.col("level") == level)
    entries = index.entries
    plan = _plan(policy, here, level, entries).persist()
    merged = fuse_entries(entries.where(F.col("level") == level), plan)
    above = entries.where(F.col("level") == level + 1)
    if index.ladder.mode == "key":
        above = _renamed("children", plan, above, ["zone", "column", "level", "node_id", "key"])
    rest = entries.where(~F.col("level").isin(level, level + 1))
    fresh = fuse_nodes(here, plan, merged)
    others = index.nodes.where(F.col("level") != level)
    direct = F.col("level") == level + 1
    others = _renamed("children", plan, others.where(direct), ["node_id"]).unionByName(others.where(~direct))
    if level == 0:
        up = F.col("level") > 0
        others = _renamed("leaf_ids", plan, others.where(up), ["node_id"]).unionByName(others.where(~up))
    out = rewritten(index, merged.unionByName(above).unionByName(rest), others.unionByName(fresh))
    plan.unpersist()
    return out
