"""Digests of nodes: a forest's content in one number per node, so that two copies find what differs from the top down.

A leaf's digest comes from its entries, a node's above from its keys and its children's digests in the order of their
blocks. Entries are hashed one by one and united by exclusive or, so nothing is sorted or collected per node, and the sums
are partial before they move. Node ids and files do not count: forests of the same shape and entries have equal digests
wherever and however they were written.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from blocktrail.functions.hashing import md5_number
from blocktrail.plans.build import Index
from blocktrail.plans.policy import shard_of
from blocktrail.scratch import materialise

#: What two copies of a node have in common.
PLACE = ["zone", "column", "level", "seq_lo", "seq_hi", "shard"]


def _number(text: Column, family: str) -> Column:
    if family not in ("xxhash64", "md5"):
        raise ValueError(f"unknown hash family {family}")
    return md5_number(text) if family == "md5" else F.xxhash64(text)


def node_digests(index: Index, family: str = "xxhash64") -> DataFrame:
    """(zone, column, level, seq_lo, seq_hi, shard, node_id, children, digest) of every node. A node without entries has a
    digest too. Each level is read once and its digests are written before the next. The family "md5" is for engines without
    xxhash64."""
    nodes = index.node_rows.select("zone", "column", "level", "seq_lo", "seq_hi", shard_of().alias("shard"), "node_id", "children")
    below = out = None
    for level in range(index.levels + 1):
        held = F.concat_ws("|", "key", F.array_join("ptrs", ",")) if level == 0 else F.col("key")
        own = index.at_level(level).groupBy("node_id").agg(F.bit_xor(_number(held, family)).alias("own"))
        here = nodes.where(F.col("level") == level).join(own, "node_id", "left")
        if level:
            # a policy bounds the children of a node
            listed = here.select("node_id", F.explode("children").alias("child")).join(below, "child")
            under = listed.groupBy("node_id").agg(F.array_sort(F.collect_list(F.struct("seq_lo", "shard", "digest"))).alias("under"))
            here = here.join(under, "node_id", "left").withColumn("under", F.array_join(F.transform("under", lambda u: u.digest.cast("string")), ","))
        else:
            here = here.withColumn("under", F.lit(""))
        content = F.concat_ws(":", F.coalesce("own", F.lit(0)).cast("string"), F.coalesce("under", F.lit("")))
        here = materialise(here.select(*PLACE, "node_id", "children", _number(content, family).alias("digest")), "digests")
        below = here.select(F.col("node_id").alias("child"), "seq_lo", "shard", "digest")
        out = here if out is None else out.unionByName(here)
    return out


def differing(ours: DataFrame, theirs: DataFrame, levels: int) -> DataFrame:
    """(zone, column, seq_lo, seq_hi, shard) of the leaves of `theirs` that `ours` has not, or has otherwise; both are
    node_digests.

    The walk starts at their parentless nodes and opens a node only if its digest differs, so equal parts of two forests
    cost a row for each of their highest nodes.
    """
    inner = theirs.select(F.explode("children").alias("node_id")).distinct()
    known = ours.select(*PLACE, F.col("digest").alias("own"))
    opened = leaves = None
    for level in range(levels, -1, -1):
        at = theirs.where(F.col("level") == level)
        here = at.join(inner, "node_id", "left_anti")
        if opened is not None:
            here = here.unionByName(at.join(opened, "node_id", "left_semi"))
        other = here.join(known.where(F.col("level") == level), PLACE, "left").where(~F.col("digest").eqNullSafe(F.col("own")))
        opened = other.select(F.explode("children").alias("node_id")).distinct()
        leaves = other
    return leaves.select("zone", "column", "seq_lo", "seq_hi", "shard")
