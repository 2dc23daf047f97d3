"""Policies decide from the manifest alone which nodes are combined. A plan is (node_id, new_id, sealed).

Nodes of different zones, columns or shards never meet: a node that was cut into shards is combined with equal shards of
its neighbours only.
"""

from __future__ import annotations

from dataclasses import dataclass

import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from blocktrail.operators.prefix import running

PLAN = "node_id string, new_id string, sealed boolean"
_GROUP = ["zone", "column", "shard"]


def shard_of(node_id: str = "node_id") -> Column:
    """The number behind the # of a sharded node's id; empty for others."""
    return F.regexp_extract(node_id, r"#(\d+)$", 1)


def _name(level: int, grouped: DataFrame) -> DataFrame:
    """Give each group the id of its column, zone, level, interval and shard. grouped has zone, column, shard, grp; a
    window holds the nodes of one group."""
    group = Window.partitionBy(*_GROUP, "grp")
    base = F.format_string(f"%s/z%d/L{level}/%d-%d/%s", "column", "zone", F.min("seq_lo").over(group), F.max("seq_hi").over(group), F.substring(F.md5(F.min("node_id").over(group)), 1, 6))
    named = grouped.withColumn("new_id", F.when(F.col("shard") == "", base).otherwise(F.concat(base, F.lit("#"), "shard")))
    return named.select("node_id", "new_id", "sealed")


@dataclass(frozen=True)
class FanPolicy:
    """Exactly `fan` neighbours per group; the open tail is left to the caller."""

    fan: int = 4

    def plan(self, nodes: DataFrame, level: int) -> DataFrame:
        placed = nodes.select("zone", "column", "node_id", "seq_lo", "seq_hi", shard_of().alias("shard"))
        ranked = running(placed, _GROUP, ["seq_lo", "node_id"], "seq_lo", {"rank_": ("sum", F.lit(1).cast("bigint"))})
        grouped = ranked.withColumn("grp", F.floor((F.col("rank_") - 1) / self.fan))
        return _name(level, grouped.withColumn("sealed", F.count("*").over(Window.partitionBy(*_GROUP, "grp")) >= self.fan))


@dataclass(frozen=True)
class SizePolicy:
    """Neighbours are taken while the group is under the threshold; a node at or over it stays alone. No group spans two
    stretches of block numbers, so one task packs the nodes of one stretch; a group that a stretch's end cuts is closed."""

    threshold: int = 64 << 20
    measure: str = "bytes"
    stretch: int = 1 << 16

    def plan(self, nodes: DataFrame, level: int) -> DataFrame:
        threshold, measure = self.threshold, self.measure

        def pack(pdf: pd.DataFrame) -> pd.DataFrame:
            pdf = pdf.sort_values(["seq_lo", "node_id"])
            group, held, count, groups, closed = 0, 0, 0, [], set()
            for size in pdf[measure]:
                if count and size >= threshold:  # the open group ends before a large node
                    closed.add(group)
                    group, held, count = group + 1, 0, 0
                groups.append(group)
                held, count = held + size, count + 1
                if held >= threshold:
                    closed.add(group)
                    group, held, count = group + 1, 0, 0
            return pdf.assign(inner=groups, sealed=[g in closed for g in groups])[["zone", "column", "shard", "stretch", "node_id", "seq_lo", "seq_hi", "inner", "sealed"]]

        narrow = nodes.select("zone", "column", "node_id", "seq_lo", "seq_hi", measure, shard_of().alias("shard"), F.floor(F.col("seq_lo") / self.stretch).alias("stretch"))
        # a group is the manifest rows of one stretch: one row per node, never keys or data
        packed = narrow.groupBy("zone", "column", "shard", "stretch").applyInPandas(pack, "zone int, column string, shard string, stretch bigint, node_id string, seq_lo bigint, seq_hi bigint, inner bigint, sealed boolean")
        last = narrow.groupBy(*_GROUP).agg(F.max("stretch").alias("last"))
        packed = packed.join(last, _GROUP).withColumn("sealed", F.col("sealed") | (F.col("stretch") < F.col("last")))
        return _name(level, packed.withColumn("grp", F.concat_ws("/", "stretch", "inner")))


@dataclass(frozen=True)
class SimilarityPolicy:
    """Nodes whose key sets are similar are clustered and combined; needs the entries beside the manifest."""

    least: float = 0.5
    method: str = "exact"

    def similar(self, entries: DataFrame) -> DataFrame:
        """(a, b, similarity) with a < b of entries(node_id, key).

        Exact by a prefix filter: keys are ordered by how many nodes hold them, rare ones first. Two sets of the
        similarity share one of the first n - ceil(least * n) + 1 of each, so pairs meet only there, never at common
        keys, and the pairs that met are counted in full. Sets of sizes too far apart are left out before.
        """
        keys = entries.select("node_id", "key").distinct()
        if self.method == "minhash":
            from pyspark.ml.feature import HashingTF, MinHashLSH

            sets = keys.groupBy("node_id").agg(F.collect_set("key").alias("keys"))  # one node's keys: bounded by node size
            vectors = HashingTF(inputCol="keys", outputCol="features", binary=True, numFeatures=1 << 18).transform(sets)
            model = MinHashLSH(inputCol="features", outputCol="hashes", numHashTables=8, seed=7).fit(vectors)
            near = model.approxSimilarityJoin(vectors, vectors, 1 - self.least + 1e-9, distCol="distance")
            return near.select(F.col("datasetA.node_id").alias("a"), F.col("datasetB.node_id").alias("b"), (1 - F.col("distance")).alias("similarity")).where("a < b").distinct()
        held = keys.groupBy("key").agg(F.count("*").alias("held"))
        sizes = keys.groupBy("node_id").agg(F.count("*").alias("n"))
        order = Window.partitionBy("node_id").orderBy("held", "key")  # one node's keys: bounded by node size
        ranked = keys.join(held, "key").join(sizes, "node_id").withColumn("at", F.row_number().over(order))
        first = ranked.where(F.col("at") <= F.col("n") - F.ceil(F.col("n") * self.least - 1e-9) + 1).select("node_id", "key", "n")
        left, right = first.toDF("a", "key", "na"), first.toDF("b", "key", "nb")
        fits = (F.least("na", "nb") >= F.greatest("na", "nb") * self.least - 1e-9) & (F.col("a") < F.col("b"))
        met = left.join(right, "key").where(fits).select("a", "b", "na", "nb").distinct()
        whole = met.join(keys.withColumnRenamed("node_id", "a"), "a").join(keys.withColumnRenamed("node_id", "b"), ["b", "key"])
        both = whole.groupBy("a", "b", "na", "nb").agg(F.count("*").alias("both"))
        return both.select("a", "b", (F.col("both") / (F.col("na") + F.col("nb") - F.col("both"))).alias("similarity")).where(F.col("similarity") >= self.least)

    def plan(self, nodes: DataFrame, level: int, entries: DataFrame | None = None) -> DataFrame:
        """Groups are the connected components of similar pairs. Each round takes the smallest label among neighbours and
        then the label of that label, so labels settle in a logarithm of rounds; it raises rather than stop early."""
        from blocktrail.scratch import materialise

        nodes = nodes.withColumn("shard", shard_of())
        pairs = self.similar(entries.join(nodes.select("node_id"), "node_id", "left_semi"))
        place = F.struct(*_GROUP)
        pairs = pairs.join(nodes.select(F.col("node_id").alias("a"), place.alias("sa")), "a").join(nodes.select(F.col("node_id").alias("b"), place.alias("sb")), "b").where("sa = sb")
        both = materialise(pairs.select("a", "b").union(pairs.select("b", "a")).toDF("node_id", "other"), "similar")
        labels = materialise(nodes.select("node_id", F.col("node_id").alias("label")), "labels")
        for _ in range(200):
            spread = both.join(labels.withColumnRenamed("node_id", "other"), "other").select("node_id", "label")
            near = labels.union(spread).groupBy("node_id").agg(F.min("label").alias("near"))
            jumped = near.join(labels.select(F.col("node_id").alias("near"), F.col("label").alias("far")), "near").select("node_id", F.least("near", "far").alias("label"))
            fresh = materialise(jumped, "labels")
            settled = fresh.join(labels.withColumnRenamed("label", "was"), "node_id").where("label <> was").isEmpty()
            labels = fresh
            if settled:
                break
        else:
            raise RuntimeError("similar nodes did not settle into groups")
        grouped = nodes.join(labels, "node_id").withColumn("grp", F.col("label")).withColumn("sealed", F.lit(True))
        return _name(level, grouped)
