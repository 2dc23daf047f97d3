"""The golden toy forest, the operators' algebra, and the invariants."""

import random

import pytest
from pyspark.sql import functions as F

from blocktrail.functions.bloom import may_hold, node_blooms
from blocktrail.functions.hashing import LevelHash
from blocktrail.operators.node import fuse, make_leaves, shard, stack
from blocktrail.operators.scan import frontier_scan, nodes_accessed
from blocktrail.plans.build import LadderSpec, build_index, check_marks, check_reachability, compact, compact_hash_ladder, consolidate, grow_ladder, level_marks
from blocktrail.plans.dag import fuse_with_parents
from blocktrail.plans.digest import differing, node_digests
from blocktrail.plans.policy import FanPolicy, SimilarityPolicy, SizePolicy

TINY = {1: "ab", 2: "ac", 3: "bd", 4: "ce", 5: "af", 6: "d", 7: "ag", 8: "fh"}
INDEXED = {"a": [1, 2, 5, 7], "b": [1, 3], "c": [2, 4], "d": [3, 6], "e": [4], "f": [5], "g": [7]}
ACCESSED = {"key": [7, 7, 7, 6, 5, 4, 3, 3, 3], "set": [9, 9, 9, 9, 7, 5, 3, 3, 3]}


def blocks(spark, upto=7, of=TINY):
    return spark.createDataFrame([(s, k) for s, ks in of.items() if s <= upto for k in ks], "_seq bigint, k string")


def tiny(spark, mode="key", merges=()):
    return build_index(blocks(spark), {"k": F.col("k")}, LadderSpec(merges, (FanPolicy(2), FanPolicy(2)), LevelHash(None), mode))


def probes(spark, keys):
    return spark.createDataFrame([(i, "k", c) for i, c in enumerate(keys)], "probe_id int, column string, key string")


def found(df):
    out = {}
    for r in df.collect():
        out.setdefault(r.key, []).append(r.seq)
    return {k: sorted(v) for k, v in out.items()}


@pytest.mark.parametrize("mode", ["key", "set"])
def test_tiny_forest(spark, mode):
    index, asked = tiny(spark, mode), probes(spark, "abcdefghz")
    assert found(frontier_scan(index, asked)) == INDEXED
    visited = {r.key: r.n for r in nodes_accessed(index, asked).groupBy("key").agg(F.sum("accessed").alias("n")).collect()}
    assert [visited[k] for k in "abcdefghz"] == ACCESSED[mode]
    assert {r.level: r.n for r in index.orphans().groupBy("level").agg(F.count("*").alias("n")).collect()} == {0: 1, 1: 1, 2: 1}
    logged = blocks(spark).select(F.lit(0).alias("zone"), F.col("_seq").alias("seq"))
    marks = {r.level: r.level_mark for r in level_marks(index, logged).collect()}
    assert marks == {0: 7, 1: 6, 2: 4}  # fresher below: w0 >= w1 >= w2
    assert check_marks(level_marks(index, logged)).count() == 0
    assert check_reachability(index).count() == 0


def test_lower_orphans_matter(spark):
    lost = found(frontier_scan(tiny(spark), probes(spark, "ag"), from_level=1))
    assert lost == {"a": [1, 2, 5]}  # ending at level 1 loses block 7


@pytest.mark.parametrize("version, a, f", [(4, [1, 2], None), (5, [1, 2, 5], [5]), (6, [1, 2, 5], [5]), (7, [1, 2, 5, 7], [5])])
def test_versions_inside_nodes(spark, version, a, f):
    got = found(frontier_scan(tiny(spark), probes(spark, "af"), version=version))
    assert got.get("a") == a and got.get("f") == f


@pytest.mark.parametrize("stop", [1, 2])
def test_early_leaf_switch(spark, stop):
    assert found(frontier_scan(tiny(spark), probes(spark, "abcdefgh"), stop_level=stop)) == INDEXED


@pytest.mark.parametrize("merges, marks", [((), {0: 8, 1: 8, 2: 8}), ((FanPolicy(2),), None)])
def test_one_more_block(spark, merges, marks):
    index = tiny(spark, merges=merges)
    index = compact(index, blocks(spark, 8).where("_seq = 8"), {"k": F.col("k")})
    assert found(frontier_scan(index, probes(spark, "abcdefgh"))) == INDEXED | {"f": [5, 8], "h": [8]}
    if marks:
        logged = blocks(spark, 8).select(F.lit(0).alias("zone"), F.col("_seq").alias("seq"))
        assert {r.level: r.level_mark for r in level_marks(index, logged).collect()} == marks


def _two(spark):
    pairs = spark.createDataFrame([(0, "k", k, s) for k, s in [("x", 1), ("y", 1), ("y", 2), ("z", 2)]], "zone int, column string, key string, seq bigint")
    listed = spark.createDataFrame([(0, 1), (0, 2)], "zone int, seq bigint")
    return make_leaves(pairs, listed, ["k"])


def test_fuse_and_stack(spark):
    entries, nodes = _two(spark)
    plan = nodes.select("node_id", F.lit("new").alias("new_id"), F.lit(True).alias("sealed"))
    merged, manifest = fuse(entries, nodes, plan)
    assert {r.key: r.ptrs for r in merged.collect()} == {"x": [1], "y": [1, 2], "z": [2]}
    again, _ = fuse(merged, manifest, manifest.select("node_id", F.lit("new").alias("new_id"), F.lit(True).alias("sealed")))
    assert {r.key: r.ptrs for r in again.collect()} == {"x": [1], "y": [1, 2], "z": [2]}  # idempotent
    grown, parents = stack(entries, nodes, plan, 1, LevelHash(None), "key")
    assert {r.key: len(r.children) for r in grown.collect()} == {"x": 1, "y": 2, "z": 1}
    grown, parents = stack(entries, nodes, plan, 1, LevelHash(None), "set")
    assert {r.key for r in grown.collect()} == {"x", "y", "z"} and len(parents.first().children) == 2
    cut = shard(merged, 2)
    assert {(r.key, tuple(r.ptrs)) for r in cut.collect()} == {(r.key, tuple(r.ptrs)) for r in merged.collect()}
    assert cut.groupBy("key").count().where("count > 1").count() == 0


def test_size_policy(spark):
    rows = [(0, "k", f"n{i}", i, i, n) for i, n in enumerate([1, 2, 3, 5, 1])]
    nodes = spark.createDataFrame(rows, "zone int, column string, node_id string, seq_lo bigint, seq_hi bigint, n_keys bigint")
    plan = {r.node_id: (r.new_id, r.sealed) for r in SizePolicy(4, "n_keys").plan(nodes, 0).collect()}
    assert plan["n0"] == plan["n1"] == plan["n2"] and plan["n0"][1]
    assert plan["n3"][1] and plan["n3"][0] != plan["n2"][0]
    assert not plan["n4"][1]


def test_fan_policy(spark):
    rows = [(0, "k", f"n{i:02d}", i, i) for i in range(25)]
    plan = FanPolicy(4).plan(spark.createDataFrame(rows, "zone int, column string, node_id string, seq_lo bigint, seq_hi bigint"), 1)
    assert plan.where("sealed").select("new_id").distinct().count() == 6 and plan.where("not sealed").count() == 1


def test_similarity_policies(spark):
    sets = {"p": "abcd", "q": "abce", "r": "xyz", "s": "xyzw"}
    entries = spark.createDataFrame([(n, k) for n, ks in sets.items() for k in ks], "node_id string, key string")
    assert {(r.a, r.b) for r in SimilarityPolicy(0.5).similar(entries).collect()} == {("p", "q"), ("r", "s")}
    assert {(r.a, r.b) for r in SimilarityPolicy(0.5, "minhash").similar(entries).collect()} <= {("p", "q"), ("r", "s")}
    index = build_index(spark.createDataFrame([(i, k) for i, n in enumerate(sets) for k in sets[n]], "_seq bigint, k string"), {"k": F.col("k")}, LadderSpec((SimilarityPolicy(0.5),), (FanPolicy(2),), LevelHash(None)))
    assert index.nodes.where("level = 0").count() == 2
    assert found(frontier_scan(index, probes(spark, "ax"))) == {"a": [0, 1], "x": [2, 3]}


@pytest.mark.parametrize("ladder", [grow_ladder(2, 3, (50, 20, 7)), grow_ladder(3, 2, None), compact_hash_ladder(2, 16), LadderSpec((FanPolicy(2),), (FanPolicy(2),), LevelHash((8,)), shard_parts=3), LadderSpec((SizePolicy(10, "n_keys"),), (SizePolicy(20, "n_keys"),), LevelHash((16,)), allow_underfull=True), grow_ladder(2, 2, (9, 3), "md5", "set")], ids=["grow", "raw", "production", "shard", "size", "md5-set"])
def test_ladders_never_lose_a_block(spark, ladder):
    rng = random.Random(4)
    data = {s: {f"u{rng.randrange(40)}" for _ in range(rng.randrange(0, 9))} for s in range(30)}
    rows = blocks(spark, 99, data)
    listed = spark.createDataFrame([(s,) for s in data], "_seq bigint").join(rows, "_seq", "left")
    index = build_index(listed, {"k": F.col("k")}, ladder)
    keys = [f"u{i}" for i in range(42)]
    got = found(frontier_scan(index, probes(spark, keys)))
    for k in keys:
        assert {s for s, ks in data.items() if k in ks} == set(got.get(k, []))
    assert check_reachability(index).count() == 0
    blooms = node_blooms(index.entries)
    pairs = index.entries.select("node_id", "key").distinct()
    assert may_hold(pairs, blooms).count() == pairs.count()


def test_steps_equal_rebuild_and_empty(spark):
    keys = {"k": F.col("k")}
    index = build_index(blocks(spark, 2), keys, grow_ladder(2, 2, (16, 4)))
    for s in (4, 5, 8):
        last = {4: 2, 5: 4, 8: 5}[s]
        index = compact(index, blocks(spark, s).where(F.col("_seq") > last), keys)
    assert found(frontier_scan(index, probes(spark, "abcdefgh"))) == INDEXED | {"f": [5, 8], "h": [8]}
    assert index.nodes.where(F.size("parents") > 1).count() == 0
    nothing = build_index(blocks(spark, 0), keys, grow_ladder(2, 2, (16, 4)))
    assert frontier_scan(nothing, probes(spark, "a")).count() == 0


@pytest.mark.parametrize("mode", ["key", "set"])
@pytest.mark.parametrize("level", [0, 1])
def test_nodes_with_parents_fuse(spark, mode, level):
    """As a graph: neighbours under different parents become one node with both parents, and nothing gets lost."""
    index = tiny(spark, mode)
    ids = [r.node_id for r in index.nodes.where(F.col("level") == level).orderBy("seq_lo").collect()]

    class Middle:
        def plan(self, nodes, level):
            groups = {ids[1]: "m", ids[2]: "m"} if level == 0 else {ids[0]: "m", ids[1]: "m"}
            rows = [(i, f"k/z0/L{level}/{groups.get(i, i)}", True) for i in ids]
            return spark.createDataFrame(rows, "node_id string, new_id string, sealed boolean")

    graph = fuse_with_parents(index, Middle(), level)
    assert found(frontier_scan(graph, probes(spark, "abcdefgh"))) == INDEXED
    assert check_reachability(graph).count() == 0
    assert graph.nodes.where(F.col("level") == level).count() == len(ids) - 1
    if level == 0:
        assert graph.nodes.where(F.size("parents") == 2).count() == 1
    assert found(frontier_scan(graph, probes(spark, "ab"), stop_level=1)) == {k: INDEXED[k] for k in "ab"}


def test_segments_fold_into_one(spark):
    index = compact(tiny(spark), blocks(spark, 8).where("_seq = 8"), {"k": F.col("k")})
    one = consolidate(index)
    assert len(one.segments) == 1 < len(index.segments)
    assert found(frontier_scan(one, probes(spark, "abcdefgh"))) == found(frontier_scan(index, probes(spark, "abcdefgh")))


def test_hash_rules():
    with pytest.raises(ValueError):
        LevelHash((8, 8))
    with pytest.raises(ValueError):
        LevelHash((8,), "sha")


@pytest.mark.parametrize("mode", ["key", "set"])
def test_digests_find_what_differs(spark, mode):
    """Equal forests have equal digests; one changed block shows in its leaf and in the nodes above it, nowhere else."""
    first, second = (node_digests(tiny(spark, mode)) for _ in range(2))
    assert first.count() and differing(first, second, 2).count() == 0
    changed = build_index(blocks(spark, of=TINY | {3: "bx"}), {"k": F.col("k")}, LadderSpec((), (FanPolicy(2), FanPolicy(2)), LevelHash(None), mode))
    other = node_digests(changed)
    assert {(r.level, r.seq_lo) for r in first.join(other, ["level", "seq_lo", "digest"], "left_anti").collect()} == {(0, 3), (1, 3), (2, 1)}
    assert [r.seq_lo for r in differing(first, other, 2).collect()] == [3]
    assert sorted(r.seq_lo for r in differing(first.where("seq_lo < 5"), first, 2).collect()) == [5, 6, 7]  # what a copy lacks
    assert differing(first.limit(0), first.limit(0), 2).count() == 0
