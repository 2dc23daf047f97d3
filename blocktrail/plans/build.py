"""Building and compacting the forest: leaves in arrival order, fused by policy, stacked level by level."""

from __future__ import annotations

import time
import uuid
from collections.abc import Iterable, Mapping
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass, field, replace
from functools import cached_property

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from blocktrail.functions.hashing import LevelHash
from blocktrail.operators.node import NODES, fuse_entries, fuse_nodes, leaf_pairs, make_leaves, shard, shard_nodes, stack_entries, stack_nodes
from blocktrail.operators.prefix import running
from blocktrail.plans.policy import FanPolicy, shard_of
from blocktrail.scratch import Files, materialise, scratch_path


@dataclass(frozen=True)
class LadderSpec:
    """How a forest grows. merges are the same-level policies applied at the leaves one after another (the production
    ladder has two compactions); adds is one policy per level above. With shard_parts every leaf is first cut by its keys,
    and only equal shards are combined from then on."""

    merges: tuple = (FanPolicy(4),)
    adds: tuple = (FanPolicy(4), FanPolicy(4))
    hashing: LevelHash = field(default_factory=LevelHash)
    mode: str = "key"
    allow_underfull: bool = False
    shard_parts: int = 1

    @property
    def levels(self) -> int:
        return len(self.adds)


def grow_ladder(fan: int = 4, levels: int = 2, moduli: tuple[int, ...] | None = (1 << 20, 1 << 16, 1 << 12), family: str = "xxhash64", mode: str = "key") -> LadderSpec:
    """Fuse the leaves once, then stack level by level."""
    return LadderSpec((FanPolicy(fan),), (FanPolicy(fan),) * levels, LevelHash(moduli, family), mode)


def compact_hash_ladder(fan: int = 4, modulus: int = 1 << 16, family: str = "xxhash64") -> LadderSpec:
    """The production ladder: two compactions of raw-key nodes, then one hashed level over them."""
    return LadderSpec((FanPolicy(fan), FanPolicy(fan)), (FanPolicy(fan),), LevelHash((modulus,), family))


#: What lies on disk per node; parents follow from the children of the level above.
NODE_ROWS = NODES.replace(" parents array<string>,", "")
_ROW = [f.split()[0] for f in NODE_ROWS.split(", ")]
_STATS = "column string, pointers bigint, blocks bigint, sketch binary"


@dataclass(frozen=True)
class ColumnStats:
    pointers: int
    blocks: int
    keys: int


@dataclass(frozen=True)
class Index:
    """A forest on disk, in segments that are written once: entries, and node rows. Two small parts are replaced as it
    grows: the entries of leaves that are still open, and the waiting nodes (open, or below the top without a parent),
    which a policy bounds. What is covered is never read again to grow, nor rewritten.

    Entries lie by zone, column and level and are sorted by key in files, so a probe reads one folder of each segment and
    skips row groups.
    """

    spark: SparkSession
    root: str
    ladder: LadderSpec
    segments: tuple[str, ...] = ()
    open_segment: str | None = None
    manifests: tuple[str, ...] = ()
    waiting_path: str | None = None
    stats_path: str | None = None
    blooms_path: str | None = None
    #: Keeps upper levels in memory for all readers (tier.IndexCache); None reads from disk.
    cache: object | None = field(default=None, compare=False)
    #: (step, seconds) of the growth that made this forest.
    timings: tuple[tuple[str, float], ...] = field(default=(), compare=False)
    _held: dict = field(default_factory=dict, compare=False, repr=False)

    @property
    def levels(self) -> int:
        return self.ladder.levels

    def read(self, paths: Iterable[str]) -> DataFrame:
        paths = [p for p in dict.fromkeys(paths) if p]
        schema = "node_id string, key string, ptrs array<bigint>, children array<string>, seg string, open int, zone int, column string, level int"
        found = self.spark.read.option("basePath", self.root).schema(schema).parquet(*paths) if paths else self.spark.createDataFrame([], schema)
        return found.select("zone", "column", "level", "node_id", "key", "ptrs", "children")

    @cached_property
    def entries(self) -> DataFrame:
        return self.read([*self.segments, self.open_segment or ""])

    def at_level(self, level: int, columns: Iterable[str] | None = None, zones: Iterable[int] | None = None) -> DataFrame:
        """Entries of a level; folders of other levels, columns and zones are not opened."""
        from_memory = self.cache.level(self, level) if self.cache is not None else None
        out = from_memory if from_memory is not None else self.entries.where(F.col("level") == level)
        if columns is not None:
            out = out.where(F.col("column").isin(*columns))
        return out if zones is None else out.where(F.col("zone").isin(*zones))

    @cached_property
    def _rows(self) -> DataFrame:
        """Node rows of all segments: every sealed node."""
        paths = list(self.manifests)
        schema = NODE_ROWS + ", part string"
        found = self.spark.read.option("basePath", self.root).schema(schema).parquet(*paths) if paths else self.spark.createDataFrame([], schema)
        return found.select(*_ROW)

    @cached_property
    def waiting(self) -> DataFrame:
        return self.spark.read.schema(NODE_ROWS).parquet(self.waiting_path) if self.waiting_path else self.spark.createDataFrame([], NODE_ROWS)

    @cached_property
    def node_rows(self) -> DataFrame:
        """All nodes, without their parents."""
        return self._rows.unionByName(self.waiting.where("not sealed"))

    @cached_property
    def nodes(self) -> DataFrame:
        """All nodes with their parents; for people and checks, as lookups need orphans alone."""
        up = self._rows.where("level > 0").select(F.col("node_id").alias("parent"), F.explode("children").alias("node_id"))
        parents = up.groupBy("node_id").agg(F.array_sort(F.collect_set("parent")).alias("parents"))  # few per node, by construction one
        out = self.node_rows.join(parents, "node_id", "left").withColumn("parents", F.coalesce("parents", F.expr("cast(array() as array<string>)")))
        return out.select(*[f.split()[0] for f in NODES.split(", ")])

    def orphans(self) -> DataFrame:
        """Nodes without a parent: the top level's, and those that wait."""
        return self._rows.where(F.col("level") == self.levels).unionByName(self.waiting.where(F.col("level") < self.levels) if self.levels else self.waiting.where("not sealed"))

    def stats(self) -> dict[str, ColumnStats]:
        """Per column pointers, blocks and distinct keys (from a mergeable sketch), kept beside the forest."""
        if "stats" not in self._held:
            rows = self.spark.read.schema(_STATS).parquet(self.stats_path).select("column", "pointers", "blocks", F.hll_sketch_estimate("sketch").alias("n")).collect() if self.stats_path else []
            self._held["stats"] = {r["column"]: ColumnStats(int(r.pointers), int(r.blocks), int(r.n or 0)) for r in rows}  # one row per column
        return self._held["stats"]

    def path(self, tag: str) -> str:
        return f"{self.root}/{tag}-{uuid.uuid4().hex[:10]}"

    def describe(self) -> dict:
        """What a generation file needs to name this forest."""
        return {"segments": list(self.segments), "open": self.open_segment, "manifests": list(self.manifests), "waiting": self.waiting_path, "stats": self.stats_path, "blooms": self.blooms_path, "timings": [list(t) for t in self.timings], "levels": self.levels, "mode": self.ladder.mode, "hashing": {"moduli": self.ladder.hashing.moduli, "family": self.ladder.hashing.family}}

    def paths(self) -> list[str]:
        return [p for p in (*self.segments, self.open_segment, *self.manifests, self.waiting_path, self.stats_path, self.blooms_path) if p]


def index_from(spark: SparkSession, root: str, ladder: LadderSpec, told: dict, cache: object | None = None) -> Index:
    """The forest that a generation file names."""
    return Index(spark, root, ladder, tuple(told["segments"]), told["open"], tuple(told["manifests"]), told["waiting"], told["stats"], told.get("blooms"), cache, tuple((n, s) for n, s in told.get("timings", ())))


def _store(df: DataFrame, path: str) -> str:
    """A segment: folders by open, zone, column and level, the same for all, so that one scan reads any set of them; sorted
    by key inside files, so that a pushed key skips row groups. Returns the folder of what is not open."""
    df = df if "open" in df.columns else df.withColumn("open", F.lit(0))
    by = ("open", "zone", "column", "level")
    df.sortWithinPartitions(*by, "key").write.partitionBy(*by).parquet(path)
    return f"{path}/open=0"


def _store_nodes(index: Index, rows: DataFrame) -> str:
    path = index.path("part=nodes")
    rows.select(*_ROW).write.partitionBy("column", "level").parquet(path)
    return path


def _store_waiting(index: Index, rows: DataFrame) -> str:
    path = index.path("waiting")
    rows.select(*_ROW).coalesce(8).write.parquet(path)
    return path


def _store_stats(index: Index, pairs: DataFrame, nodes: DataFrame) -> str:
    """Sketches of the new pairs united with those before: one row per column."""
    fresh = nodes.groupBy("column").agg(F.count_distinct("zone", "seq_lo").alias("blocks"))
    held = pairs.groupBy("column").agg(F.count("*").alias("pointers"), F.hll_sketch_agg("key", F.lit(14)).alias("sketch"))
    both = fresh.join(held, "column", "left").select("column", F.coalesce("pointers", F.lit(0)).cast("bigint").alias("pointers"), F.col("blocks").cast("bigint").alias("blocks"), "sketch")
    if index.stats_path:
        both = both.unionByName(index.spark.read.schema(_STATS).parquet(index.stats_path))
    path = index.path("stats")
    both.groupBy("column").agg(F.sum("pointers").alias("pointers"), F.sum("blocks").alias("blocks"), F.hll_union_agg("sketch").alias("sketch")).coalesce(1).write.parquet(path)
    return path


def leaves_of(blocks: DataFrame, keys: Mapping[str, Column], seq: str = "_seq", zone: Column | None = None) -> tuple[DataFrame, DataFrame]:
    pairs = leaf_pairs(blocks, keys, seq, zone)
    listed = blocks.select((F.lit(0) if zone is None else zone).cast("int").alias("zone"), F.col(seq).cast("bigint").alias("seq")).distinct()
    return pairs, listed


def _plan(policy, nodes: DataFrame, level: int, entries: DataFrame) -> DataFrame:
    return policy.plan(nodes, level, entries) if hasattr(policy, "similar") else policy.plan(nodes, level)


def grow(index: Index, pairs: DataFrame, listed: DataFrame, columns: list[str]) -> Index:
    """Take leaves in: they fuse with the open leaf orphans, then parents grow from the orphans of each level until no
    level makes a node. One write per step; a level is written before the next one starts. Only new leaves, open leaves
    and children that get a parent are read."""
    ladder, spark = index.ladder, index.spark
    timings: list[tuple[str, float]] = []
    held: list[str] = []
    started = time.perf_counter()

    def done(name: str) -> None:
        nonlocal started
        now = time.perf_counter()
        timings.append((name, now - started))
        started = now

    def hold(df: DataFrame, tag: str = "step") -> DataFrame:
        held.append(index.path(tag))
        return materialise(df, tag, path=held[-1])

    # bare pairs first: the leaf entries, the manifest and the sketches all come from them
    pairs = hold(pairs, "pairs")
    done("leaf pairs")
    fresh, fresh_nodes = make_leaves(pairs, listed, columns)
    if ladder.shard_parts > 1:
        fresh = shard(fresh, ladder.shard_parts)
        fresh_nodes = shard_nodes(fresh_nodes, fresh, ladder.shard_parts)
    fresh_nodes = hold(fresh_nodes)
    side = ThreadPoolExecutor(2)  # small writes that nothing waits for
    stats_path = side.submit(_store_stats, index, pairs, fresh_nodes)
    none = F.expr("cast(array() as array<string>)")
    open_before = index.waiting.where("level = 0 and not sealed").withColumn("parents", none)
    work = fresh.unionByName(index.read([index.open_segment])) if index.open_segment else fresh
    nodes = fresh_nodes.unionByName(open_before)
    merges = ladder.merges or (None,)
    for step, policy in enumerate(merges):
        last = step + 1 == len(merges)
        if policy is None:
            plan = nodes.select("node_id", F.col("node_id").alias("new_id"), F.lit(True).alias("sealed"))
            merged = work
        else:
            plan = hold(_plan(policy, nodes, 0, work))
            merged = fuse_entries(work, plan)
        path = index.path("seg=leaves")
        openness = plan.select(F.col("new_id").alias("node_id"), (~F.col("sealed")).cast("int").alias("open")).distinct()
        _store(merged.join(openness, "node_id") if last else merged, path)
        written = Files(spark, path).names("")
        work = index.read([f"{path}/{n}" for n in written if n.startswith("open=")])
        sealed_path, open_path = (f"{path}/open={x}" if f"open={x}" in written else None for x in (0, 1))
        nodes = hold(fuse_nodes(nodes, plan, work, sealed_path))
        if not last:
            nodes = nodes.withColumn("sealed", F.lit(False))
        done(f"leaves, compaction {step + 1}")
    segments = (*index.segments, *([sealed_path] if sealed_path else []))
    made, below = nodes.where("sealed"), sealed_path
    old_segments: dict[int, list[str]] = {}
    for r in index.waiting.where("sealed").select("level", "segment").distinct().collect() if index.waiting_path else []:  # few: a policy bounds what waits
        old_segments.setdefault(r.level, []).append(r.segment)
    waiting = index.waiting.where("sealed").withColumn("parents", none).unionByName(nodes)
    for level, policy in enumerate(ladder.adds, 1):
        ready = waiting.where((F.col("level") == level - 1) & F.col("sealed"))
        plan = _plan(policy, ready, level, index.read([]))
        plan = hold((plan if ladder.allow_underfull else plan.where("sealed")).withColumn("sealed", F.lit(True)))
        if plan.isEmpty():
            break
        # only segments that can hold a child are read: the one just written, and those of nodes that waited
        children = [*([below] if below else []), *old_segments.get(level - 1, ())]
        path = _store(stack_entries(index.read(children).where(F.col("level") == level - 1), plan, level, ladder.hashing, ladder.mode), index.path(f"seg=level{level}"))
        parents = hold(stack_nodes(ready, plan, level, index.read([path]), path))
        waiting = waiting.join(plan.select("node_id"), "node_id", "left_anti").unionByName(parents)
        made = made.unionByName(parents)
        segments, below = (*segments, path), path
        done(f"level {level}")
    manifest = side.submit(_store_nodes, index, made)
    waiting_path = _store_waiting(index, waiting.where((F.col("level") < ladder.levels) | ~F.col("sealed")))
    manifest, stats_path = manifest.result(), stats_path.result()
    side.shutdown()
    for path in held:  # all that stays has been written
        Files(spark, path).delete("")
    done("manifest")
    return Index(spark, index.root, ladder, segments, open_path, (*index.manifests, manifest), waiting_path, stats_path, None, index.cache, tuple(timings))


def build_index(blocks: DataFrame, keys: Mapping[str, Column], ladder: LadderSpec | None = None, seq: str = "_seq", zone: Column | None = None, tag: str = "index", root: str | None = None) -> Index:
    """Bulk construction over blocks(seq, ...)."""
    spark = blocks.sparkSession
    start = Index(spark, root or scratch_path(spark, tag), ladder or LadderSpec())
    return grow(start, *leaves_of(blocks, keys, seq, zone), list(keys))


def compact(index: Index, blocks: DataFrame, keys: Mapping[str, Column], seq: str = "_seq", zone: Column | None = None) -> Index:
    """Take in new blocks; covered nodes are neither read nor rewritten."""
    return grow(index, *leaves_of(blocks, keys, seq, zone), list(keys))


def rewritten(index: Index, entries: DataFrame, nodes: DataFrame) -> Index:
    """The forest of these sealed entries and nodes (all of them, open ones too) as one segment of each kind."""
    opened = nodes.where("not sealed").select("node_id", F.lit(1).alias("open"))
    path = index.path("seg=whole")
    _store(entries.join(opened, "node_id", "left").withColumn("open", F.coalesce("open", F.lit(0))), path)
    written = Files(index.spark, path).names("")
    sealed_path, open_path = (f"{path}/open={x}" if f"open={x}" in written else None for x in (0, 1))
    nodes = nodes.withColumn("segment", F.lit(sealed_path).cast("string"))
    manifest = _store_nodes(index, nodes.where("sealed"))
    child = index.spark.read.option("basePath", index.root).schema(NODE_ROWS + ", part string").parquet(manifest).where("level > 0").select(F.explode("children").alias("node_id")).distinct()
    lower = nodes.where((F.col("level") < index.levels) | ~F.col("sealed"))
    waiting = _store_waiting(index, lower.join(child, "node_id", "left_anti"))
    return replace(index, segments=(sealed_path,) if sealed_path else (), open_segment=open_path, manifests=(manifest,), waiting_path=waiting, blooms_path=None, _held={})


def consolidate(index: Index) -> Index:
    """Many small segments become one, with the same nodes; for stores that took in many small batches."""
    return rewritten(index, index.entries, index.node_rows)


def purge(index: Index, gone: DataFrame) -> Index:
    """The forest without pointers to the blocks of gone(seq): keys that only they held go from every level. Nodes and
    their intervals stay, so marks do. One rewrite of the forest, for the rare upkeep that removes data for good."""
    leaf = index.entries.where("level = 0").select("zone", "column", "level", "node_id", "key", F.explode("ptrs").alias("seq")).join(gone.select("seq"), "seq", "left_anti")
    whole = materialise(leaf.groupBy("zone", "column", "level", "node_id", "key").agg(F.array_sort(F.collect_list("seq")).alias("ptrs")).withColumn("children", F.expr("cast(array() as array<string>)")), "purged")
    held = whole
    for level in range(1, index.levels + 1):
        below = held.select("zone", "column", F.col("node_id").alias("child"), index.ladder.hashing.next_key(F.col("key"), level).alias("key")).distinct()
        here = index.entries.where(F.col("level") == level)
        if index.ladder.mode == "set":
            own = index.node_rows.where(F.col("level") == level).select("node_id", F.explode("children").alias("child"))
            kept = here.join(own, "node_id").join(below, ["zone", "column", "child", "key"], "left_semi").select("zone", "column", "level", "node_id", "key").distinct()
            kept = kept.select("*", F.expr("cast(array() as array<bigint>)").alias("ptrs"), F.expr("cast(array() as array<string>)").alias("children"))
        else:
            kept = here.select("zone", "column", "level", "node_id", "key", F.explode("children").alias("child")).join(below, ["zone", "column", "child", "key"], "left_semi")
            kept = kept.groupBy("zone", "column", "level", "node_id", "key").agg(F.array_sort(F.collect_list("child")).alias("children")).withColumn("ptrs", F.expr("cast(array() as array<bigint>)"))
        held = materialise(kept.select("zone", "column", "level", "node_id", "key", "ptrs", "children"), "purged")
        whole = whole.unionByName(held)
    sizes = whole.groupBy("node_id").agg(F.count("*").alias("k"), F.sum(F.size("ptrs") + F.size("children")).cast("bigint").alias("p"))
    nodes = index.node_rows.join(sizes, "node_id", "left").withColumn("n_keys", F.coalesce("k", F.lit(0)).cast("bigint")).withColumn("n_ptrs", F.coalesce("p", F.lit(0)).cast("bigint")).select(*_ROW)
    return rewritten(index, whole, nodes)


def with_blooms(index: Index) -> Index:
    """The forest with Bloom words of every node beside it, for the Bloom rule of lookups."""
    from blocktrail.functions.bloom import node_blooms

    place = index.node_rows.select("node_id", "column", "level")
    path = index.path("blooms")
    node_blooms(index.entries).join(place, "node_id").sortWithinPartitions("word", "node_id").write.partitionBy("column", "level").parquet(path)
    return replace(index, blooms_path=path, _held={})


def level_marks(index: Index, logged: DataFrame) -> DataFrame:
    """(zone, column, level, level_mark): the largest logged number up to which every logged block(zone, seq) is covered
    by a node of that level or above. A node above stands on nodes of the level, so the level's own nodes are the cover;
    they are complete up to a point where they hold as many blocks as the log. Null if nothing is covered."""
    by = ["zone", "column", "level"]
    shards = index.node_rows.where(shard_of().isin("", "0"))
    cover = running(shards.select(*by, "seq_lo", "seq_hi", "n_blocks", "node_id"), by, ["seq_lo", "seq_hi", "node_id"], "seq_lo", {"held": ("sum", F.col("n_blocks")), "reach": ("max", F.col("seq_hi"))})
    ranked = running(logged.select("zone", "seq").distinct(), ["zone"], ["seq"], "seq", {"rank": ("sum", F.lit(1).cast("bigint"))})
    met = cover.join(ranked.withColumnRenamed("seq", "reach"), ["zone", "reach"]).where("held = rank")
    every = index.node_rows.select("zone", "column").distinct().withColumn("level", F.explode(F.sequence(F.lit(0), F.lit(index.levels))))
    marks = met.groupBy(*by).agg(F.max("reach").alias("level_mark"))
    return every.join(marks, by, "left")


def check_marks(marks: DataFrame) -> DataFrame:
    """Rows that break w0 >= w1 >= ... >= wn: a level above never knows more than the one below. Must be empty."""
    below = marks.select("zone", "column", (F.col("level") + 1).alias("level"), F.col("level_mark").alias("below"))
    return marks.join(below, ["zone", "column", "level"]).where(F.coalesce(F.col("level_mark"), F.lit(-1)) > F.coalesce(F.col("below"), F.lit(-1)))


def check_reachability(index: Index) -> DataFrame:
    """Stored keys from which no pointer leads to a node that holds the (hashed) key. Must be empty; level 0 is checked
    against data by the caller."""
    up = index.entries.where("level > 0")
    if index.ladder.mode == "set":
        up = up.drop("children").join(index.node_rows.select("node_id", "children"), "node_id")
    wanted = up.select("column", "level", "node_id", "key", F.explode("children").alias("child"))
    held = None
    for level in range(index.levels):
        below = index.entries.where(F.col("level") == level).select("column", F.lit(level + 1).alias("level"), F.col("node_id").alias("child"), index.ladder.hashing.next_key(F.col("key"), level + 1).alias("key"))
        held = below if held is None else held.unionByName(below)
    if held is None:
        return up.select("column", "level", "node_id", "key").limit(0)
    good = wanted.join(held.distinct(), ["column", "level", "child", "key"], "left_semi").select("column", "level", "node_id", "key").distinct()
    return up.select("column", "level", "node_id", "key").join(good, ["column", "level", "node_id", "key"], "left_anti")
