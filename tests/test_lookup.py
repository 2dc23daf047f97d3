"""How lookups read: keys in the reader, one scan a level, rules, zones, caches, shards; and no cap on a predicate's size."""

import random
import re

import pytest
from pyspark.sql import functions as F

from blocktrail.functions.hashing import LevelHash
from blocktrail.operators import scan
from blocktrail.operators.chunk import Zoning, range_bounds
from blocktrail.operators.prefix import running
from blocktrail.operators.sample import sample_by_key, theta_join
from blocktrail.plans.access import choose_path
from blocktrail.plans.build import LadderSpec, build_index, check_marks, compact, grow_ladder, level_marks, with_blooms
from blocktrail.plans.policy import FanPolicy, SimilarityPolicy, SizePolicy, shard_of
from blocktrail.plans.predicates import And, Eq, In, Or, Residual
from blocktrail.sources.feed import CompactionPolicy, Feed
from blocktrail.spec import FeedSpec, Field, parse_feed
from blocktrail.tables import conversations_table, events_table, lineitem_table, zoned_events
from tests.conftest import SMALL


def plan_of(df):
    df.sparkSession.conf.set("spark.sql.maxMetadataStringLength", "5000")
    return df._jdf.queryExecution().toString()


def data(spark, n=64, users=40, seed=3):
    rng = random.Random(seed)
    held = {s: sorted({f"u{rng.randrange(users)}" for _ in range(rng.randrange(1, 9))}) for s in range(n)}
    return held, spark.createDataFrame([(s, k) for s, ks in held.items() for k in ks], "_seq bigint, k string")


def test_keys_reach_the_reader(spark):
    table = events_table(spark, SMALL)
    for level in range(table.index.levels, -1, -1):
        key = scan._lkey(table.index, level, "8")
        text = plan_of(scan.probe_level(table.index, level, {"user_id": [key]}))
        pushed = re.findall(r"PushedFilters: \[(.*?)\]", text)
        assert len(pushed) == 1 and f"EqualTo(key,{key})" in pushed[0] or f"In(key, [{key}" in pushed[0]
        parts = re.findall(r"PartitionFilters: \[(.*?)\], PushedFilters", text)
        assert "column#" in parts[0] and f"level#" in parts[0]
    probes = spark.createDataFrame([(0, "user_id", "8")], "probe_id int, column string, key string")
    text = plan_of(scan.frontier_scan(table.index, probes, columns=["user_id"], keys=["8"]).select("seq")).split("== Physical Plan ==")[-1]
    scans = [x for x in re.findall(r"PushedFilters: \[(.*?)\]", text) if "key" in x]
    assert len(scans) == table.index.levels + 1  # each level once
    assert all("EqualTo(key," in x or "In(key," in x for x in scans)


def test_blocks_are_pruned_by_stored_numbers(spark):
    for table, wanted in ((lineitem_table(spark, SMALL), Eq("vertex", "11486:5")), (conversations_table(spark, SMALL), Eq("turn_of", "0:0"))):
        text = plan_of(table.lookup(wanted, path="index")).split("== Physical Plan ==")[-1]
        assert "Join" not in text and ("EqualTo(_seq" in text or "In(_seq" in text or "LessThanOrEqual(_seq" in text or "false" in text.lower() or "LocalTableScan" in text)


def test_path_choice_reads_no_level(spark, monkeypatch):
    table = events_table(spark, SMALL)
    assert table.index.stats()["user_id"].keys == table.blocks.select("user_id").distinct().count()
    monkeypatch.setattr(type(table.index), "entries", property(lambda self: pytest.fail("a level was read")))
    assert choose_path(table, Eq("user_id", 8)).path in ("index", "scan")


@pytest.mark.parametrize("mode", ["key", "set"])
@pytest.mark.parametrize("rule", ["visit", "cost", "bloom"])
def test_rules_find_alike(spark, mode, rule):
    held, rows = data(spark)
    index = build_index(rows.where("_seq < 50"), {"k": F.col("k")}, LadderSpec((FanPolicy(3),), (FanPolicy(2), FanPolicy(2)), LevelHash((16, 5)), mode))
    index = with_blooms(compact(index, rows.where("_seq >= 50"), {"k": F.col("k")}))
    keys = [f"u{i}" for i in range(42)]
    asked = [(i, "k", k) for i, k in enumerate(keys)]
    want = {(k, s) for s, ks in held.items() for k in ks}
    walk = scan.needle_walk(index, asked, orphan_rule=rule)
    assert {(k, s) for _, _, k, s in walk.found} == want
    assert {(k, s) for _, _, k, s in scan.needle_walk(index, asked, stop_level=1, orphan_rule=rule).found} == want
    assert {(k, s) for _, _, k, s in scan.needle_walk(index, asked, version=30).found} == {(k, s) for k, s in want if s <= 30}
    if rule != "bloom":
        probes = spark.createDataFrame(asked, "probe_id int, column string, key string")
        assert {(r.key, r.seq) for r in scan.frontier_scan(index, probes, orphan_rule=rule).collect()} == want
    if rule == "visit":
        counted = scan.nodes_accessed(index, probes).groupBy("level").agg(F.sum("accessed").alias("n")).collect()
        assert {r.level: r.n for r in counted if r.n} == {k: v for k, v in walk.visited.items() if v}
    if rule == "bloom":
        plain = scan.needle_walk(index, asked)
        assert sum(walk.visited.values()) < sum(plain.visited.values())
        with pytest.raises(ValueError):
            scan.frontier_scan(index, spark.createDataFrame(asked, "probe_id int, column string, key string"), orphan_rule="bloom")


def test_walks_past_their_bounds_go_on_as_plans(spark, monkeypatch):
    table = events_table(spark, SMALL)
    whole = {r.seq for r in table.candidates(Eq("user_id", 8)).collect()}
    for name in ("MOST_HITS", "MOST_ORPHANS"):
        table.index._held.clear()
        with monkeypatch.context() as m:
            m.setattr(scan, name, 1)
            assert table.few_candidates(Eq("user_id", 8)) is None
            assert {r.seq for r in table.candidates(Eq("user_id", 8)).collect()} == whole
            assert {r.seq for r in table.candidates(And((Eq("user_id", 8), Eq("k", 3)))).collect()} <= whole
    table.index._held.clear()


def test_many_branches(spark):
    table = events_table(spark, SMALL)
    wanted = Or(tuple(Eq("user_id", i) for i in range(70)))
    assert table.lookup(wanted, path="index").count() == table.blocks.where("user_id < 70").count()
    assert table.candidates(wanted).count() == table.blocks.where("user_id < 70").select("_seq").distinct().count()


def test_shards_combine_with_equal_shards(spark):
    held, rows = data(spark)
    for policy in (FanPolicy(4), SizePolicy(12, "n_keys", stretch=32)):
        index = build_index(rows, {"k": F.col("k")}, LadderSpec((policy,), (FanPolicy(2),), LevelHash((8,)), shard_parts=3))
        nodes = index.node_rows.withColumn("shard", shard_of())
        assert nodes.where("shard = ''").count() == 0
        merged = nodes.where("level = 0 and n_blocks > 1")
        assert merged.count() > 3 and merged.select("shard").distinct().count() == 3
        keys = index.entries.where("level = 0").withColumn("shard", shard_of()).select("key", "shard").distinct()
        assert keys.groupBy("key").count().where("count > 1").count() == 0  # a key stays in its shard
        found = scan.needle_walk(index, [(0, "k", "u7")]).found
        assert {s for _, _, _, s in found} == {s for s, ks in held.items() if "u7" in ks}
    logged = spark.createDataFrame([(0, s) for s in held], "zone int, seq bigint")
    index = build_index(rows, {"k": F.col("k")}, LadderSpec((FanPolicy(4),), (FanPolicy(2),), LevelHash((8,)), shard_parts=3))
    assert {r.level: r.level_mark for r in level_marks(index, logged).collect()} == {0: 63, 1: 63}


def test_no_policy_sorts_a_column_in_one_window(spark):
    rows = spark.range(5000).select(F.lit(0).alias("zone"), F.lit("k").alias("column"), F.format_string("n%05d", "id").alias("node_id"), F.col("id").alias("seq_lo"), F.col("id").alias("seq_hi"))
    plan = FanPolicy(7).plan(rows, 1)
    assert plan.where("sealed").select("new_id").distinct().count() == 714 and plan.where("not sealed").count() == 2
    ranked = running(rows, ["column"], ["seq_lo"], "seq_lo", {"at": ("sum", F.lit(1).cast("bigint")), "top": ("max", F.col("seq_hi"))}, stretch=64)
    assert ranked.where("at <> seq_lo + 1 or top <> seq_lo").count() == 0
    text = plan_of(level_marks(events_table(spark, SMALL).index, events_table(spark, SMALL).logged.where("seq < 10")))
    assert "stretch_" in text


def test_running_sums_move_rows_once(spark):
    """Against a plain loop, with nulls in groups, order and values; the join to the totals needs no exchange of the rows."""
    rng = random.Random(3)
    rows = [(rng.choice([None, 1, 2]), rng.choice([None, "a", "b"]), rng.choice([None, *range(300)]), i, rng.choice([None, *range(9)])) for i in range(1500)]
    df = spark.createDataFrame(rows, "z int, c string, s bigint, i int, v bigint")
    out = running(df, ["z", "c"], ["s", "i"], "s", {"total": ("sum", F.col("v")), "most": ("max", F.col("v"))}, stretch=16)
    planned = out._jdf.queryExecution().executedPlan().toString()
    assert planned.count("Exchange hashpartitioning") == 4  # rows, partial totals, totals by group, totals by stretch
    got = {r.i: (r.total, r.most) for r in out.collect()}
    assert len(got) == len(rows)
    held = {}
    for z, c, _, i, v in sorted(rows, key=lambda r: (r[2] is not None, r[2] or 0, r[3])):
        total, most = held.get((z, c), (None, None))
        if v is not None:
            total, most = (total or 0) + v, max(v, -1 if most is None else most)
        held[z, c] = total, most
        assert got[i] == (total, most)


def test_long_chains_of_similar_nodes(spark):
    """Neighbours alike, ends far apart: one group, however long the chain."""
    rows = spark.createDataFrame([(i, f"x{j}") for i in range(90) for j in range(i, i + 6)], "_seq bigint, k string")
    index = build_index(rows, {"k": F.col("k")}, LadderSpec((SimilarityPolicy(0.6),), (), LevelHash(None)))
    assert index.node_rows.count() == 1
    sets = {f"n{i}": {f"x{j}" for j in range(i, i + 6)} | {"common"} for i in range(30)}
    entries = spark.createDataFrame([(n, k) for n, ks in sets.items() for k in ks], "node_id string, key string")
    want = {(a, b) for a in sets for b in sets if a < b and len(sets[a] & sets[b]) / len(sets[a] | sets[b]) >= 0.5}
    assert {(r.a, r.b) for r in SimilarityPolicy(0.5).similar(entries).collect()} == want


@pytest.mark.parametrize("policy", ["hash", "range", "round_robin"])
def test_zones(spark, tmp_path, policy):
    events = spark.read.parquet(f"{SMALL}/events.parquet").drop("props").where("event_id < 400")
    spec = FeedSpec("events", [Field("event_id", "bigint"), Field("ts", "timestamp_ntz", "primary"), Field("user_id", "bigint", "indexed"), Field("event_type", "string", "indexed"), Field("value", "double")], chunk_rows=50, zone=(policy, None if policy == "round_robin" else "user_id", 4))
    feed = Feed.create(spark, f"file://{tmp_path}/feed", spec, ladder=grow_ladder(2, 2, (64, 16)))
    feed.ingest(events.where("event_id < 200"), ["event_id"], sync=True)
    feed.ingest(events.where("event_id >= 200"), ["event_id"], sync=True)
    assert feed.index().node_rows.select("zone").distinct().count() == 4
    assert all(v == 0 for v in feed.validate().values()) and check_marks(feed.marks()).count() == 0
    table = feed.table()
    for wanted in (Eq("user_id", 8), In("user_id", (1, 8, 700)), And((Eq("user_id", 8), Eq("event_type", "error"))), Eq("event_type", "error"), Or((Eq("user_id", 3), Eq("event_type", "signup")))):
        assert feed.lookup(wanted, path="index").count() == events.where(wanted.column()).count()
    if policy == "round_robin":
        assert table.zones_of(Eq("user_id", 8)) is None
        return
    assert len(table.zones_of(Eq("user_id", 8))) == 1 and table.zones_of(Eq("event_type", "error")) is None
    assert table.zones_of(Or((Eq("user_id", 8), Eq("event_type", "error")))) is None
    assert len(table.zones_of(In("user_id", (1, 2, 140, 149)))) >= 2
    own = events.where("user_id = 8").select(feed._zoning().column("event_id").alias("z")).distinct().collect()
    assert [r.z for r in own] == table.zones_of(Eq("user_id", 8))
    text = plan_of(scan.probe_level(feed.index(), 0, {"user_id": ["8"]}, table.zones_of(Eq("user_id", 8))))
    assert "zone#" in re.findall(r"PartitionFilters: \[(.*?)\], PushedFilters", text)[0]
    again = Feed.open(spark, feed.root, ladder=feed.ladder)
    assert again._zoning() == feed._zoning()  # bounds are stored


def test_zone_literals_follow_columns(spark):
    rows = spark.range(500).select(F.col("id").alias("u"), F.format_string("k%d", "id").alias("t"))
    for key in ("u", "t"):
        for zoning in (Zoning("hash", key, 5), Zoning("hash", key, 5, family="md5"), Zoning("range", key, 5, tuple(range_bounds(rows, key, 5, exact=True)) if key == "u" else ("k2", "k3", "k4", "k5"))):
            for r in rows.select(key, zoning.column(key).alias("z")).where(f"hash({key}) % 17 = 0").collect():
                assert zoning.route({r[0]}, rows.schema[key].dataType) == [r.z]
    with pytest.raises(ValueError):
        Zoning("range", "u", 4).column("u")
    text = plan_of(zoned_events(spark, SMALL).lookup(And((Eq("user_id", 8), Residual("value > 1"))), path="index"))
    assert text


def test_cache_serves_upper_levels(spark, tmp_path):
    events = spark.read.parquet(f"{SMALL}/events.parquet").drop("props").where("event_id < 400")
    spec = FeedSpec("events", [Field("event_id", "bigint"), Field("ts", "timestamp_ntz", "primary"), Field("user_id", "bigint", "indexed")], chunk_rows=20)
    feed = Feed.create(spark, f"file://{tmp_path}/feed", spec, ladder=grow_ladder(2, 2, (64, 16)))
    feed.ingest(events, ["event_id"], sync=True)
    for user in (8, 9, 10):
        assert feed.lookup(Eq("user_id", user), path="index").count() == events.where(f"user_id = {user}").count()
    assert feed.cache.misses == 2 and feed.cache.hits >= 4 and feed.cache.hit_ratio() > 0.5
    feed.cache.clear()


def test_compaction_policy(spark, tmp_path):
    assert CompactionPolicy(8, 100).due(8) and not CompactionPolicy(8, 100).due(7) and CompactionPolicy(80, 5).due(5)
    assert CompactionPolicy(80, 500, 60).due(1, 61) and not CompactionPolicy(80, 500, 60).due(0, 61)
    events = spark.read.parquet(f"{SMALL}/events.parquet").drop("props")
    feed = Feed.create(spark, f"file://{tmp_path}/feed", FeedSpec("e", [Field("event_id", "bigint"), Field("user_id", "bigint", "indexed")], chunk_rows=50), ladder=grow_ladder(2, 1, (64,)), policy=CompactionPolicy(4, 100))
    feed.ingest(events.where("event_id < 150"), ["event_id"])
    assert feed.maintain() == 0
    feed.ingest(events.where("event_id >= 150 and event_id < 250"), ["event_id"])
    assert feed.maintain() == 5
    first = feed.index()
    held = {p: sorted(r.node_id for r in spark.read.parquet(p).select("node_id").collect()) for p in first.manifests}
    feed.ingest(events.where("event_id >= 250 and event_id < 450"), ["event_id"], sync=True)
    second = feed.index()
    assert second.manifests[: len(first.manifests)] == first.manifests and len(second.manifests) == len(first.manifests) + 1
    fresh = {r.node_id for r in spark.read.parquet(second.manifests[-1]).select("node_id").collect()}
    assert fresh and not fresh & {n for ns in held.values() for n in ns}  # only new node rows were written
    assert dict(second.timings).keys() >= {"leaf pairs", "leaves, compaction 1", "level 1", "manifest"}


def test_regex_feed_end_to_end(spark, tmp_path):
    from blocktrail.agent import agent_plan

    spec = parse_feed("FEED web READS '/in' REGEX '^(\\d+) (\\w+) took (\\d+)ms$' (id bigint, user string INDEXED, ms int) CHUNK 2 ROWS")
    raw = spark.createDataFrame([("1 ann took 5ms\n2 bob took 7ms\nbroken line\n3 ann took 900000000000ms",)], "value string")
    rows = agent_plan(raw, spec)
    assert sorted((r.id or 0, r.user or "", r.ms or 0) for r in rows.collect()) == [(0, "", 0), (1, "ann", 5), (2, "bob", 7), (3, "ann", 0)]
    feed = Feed.create(spark, f"file://{tmp_path}/feed", spec, ladder=grow_ladder(2, 1, (8,)))
    feed.ingest(rows, ["id"], sync=True)
    assert {r.id for r in feed.lookup(Eq("user", "ann"), path="index").collect()} == {1, 3}


def test_samples_and_theta_joins(spark):
    rows = spark.range(4000).select(F.pmod("id", F.lit(500)).alias("u"), "id")
    part = sample_by_key(rows, "u", 0.2, 1)
    share = part.select("u").distinct().count() / 500
    assert 0.12 < share < 0.28 and part.count() == 8 * part.select("u").distinct().count()
    assert part.exceptAll(sample_by_key(rows.repartition(3), "u", 0.2, 1)).count() == 0
    assert sample_by_key(rows, "u", 0.2, 2).join(part, "id", "left_semi").count() < part.count()
    assert sample_by_key(rows, "u", 0.0).count() == 0 and sample_by_key(rows, "u", 1.0).count() == 4000
    bounds = spark.createDataFrame([(0, 99, "a"), (100, 3999, "b")], "low bigint, high bigint, name string")
    met = theta_join(rows, bounds, F.col("id").between(F.col("low"), F.col("high")))
    assert {r.name: r.n for r in met.groupBy("name").agg(F.count("*").alias("n")).collect()} == {"a": 100, "b": 3900}
    with pytest.raises(ValueError):
        theta_join(bounds, rows, F.col("id") > F.col("low"), most=100)


def test_wide_probes_read_the_leaves_alone(spark):
    """Probes of a large part of a column read one level, few are walked from the driver, the rest descend; all agree."""
    from blocktrail.operators import lookup

    table = events_table(spark, SMALL)
    want = {(r.key, r.seq) for r in table.blocks.select(F.col("user_id").cast("string").alias("key"), F.col("_seq").alias("seq")).distinct().collect()}
    got = {}
    limits = lookup.PUSHED_KEYS, lookup.LEAF_SWITCH_AT
    try:
        for name, pushed, share in (("few", 1000, 0.1), ("leaves", 0, 0.1), ("frontier", 0, 10.0)):
            lookup.PUSHED_KEYS, lookup.LEAF_SWITCH_AT = pushed, share
            got[name] = lookup.blocks_of(table, table.blocks, "user_id", "user_id")
            assert sorted((r.key, r.seq) for r in got[name].collect()) == sorted(want), name
    finally:
        lookup.PUSHED_KEYS, lookup.LEAF_SWITCH_AT = limits
    assert plan_of(got["leaves"]).count("level#") < plan_of(got["frontier"]).count("level#")
    nobody = table.blocks.where("user_id < 0")
    assert lookup.blocks_of(table, nobody, "user_id", "user_id").count() == 0
    one = table.blocks.where("user_id = 8")
    assert {r.seq for r in lookup.blocks_of(table, one, "user_id", "user_id").collect()} == {s for k, s in want if k == "8"}
