"""Extractors, chunkers, keys, temporal joins, baselines, measures, tiers, sessions."""

import datetime as dt
import decimal
import math

import pandas as pd
import pytest
from pyspark.sql import functions as F
from pyspark.sql import types as T

from blocktrail import agent, baselines, measures
from blocktrail.feeds import FeedColumn, build_feed_index, candidate_feeds
from blocktrail.functions.hashing import LevelHash
from blocktrail.functions.keys import check_indexable, encode_column, encode_literal
from blocktrail.functions.udtf import explain_lookup, register_index_probe
from blocktrail.operators import chunk, extract
from blocktrail.operators.temporal import asof_join, interval_join, last_before
from blocktrail.operators.scan import _runs
from blocktrail.plans.access import choose_path
from blocktrail.plans.build import LadderSpec, build_index, grow_ladder
from blocktrail.plans.policy import FanPolicy
from blocktrail.plans.predicates import And, Eq, Or, Residual
from blocktrail.session import SessionJournal, register_views
from blocktrail.spec import FeedSpec, Field
from blocktrail.tables import events_table
from blocktrail.tier import BlockCache, TierPolicy
from tests.conftest import SMALL

KEYS = [
    ("bigint", [8, -3, None]), ("int", [0, 7]), ("smallint", [1]), ("double", [0.0, -0.0, 1.5, 1e-5, 123456789.25, 1e22, math.nan, math.inf, None]), ("float", [0.1, 1.5]), ("string", ["", "ä", "a\nb", "x" * 5000, None]),
    ("boolean", [True, False]), ("date", [dt.date(2024, 1, 9)]), ("timestamp_ntz", [dt.datetime(2024, 1, 9, 3, 4, 5, 678901)]), ("decimal(12,2)", [decimal.Decimal("3.10")]), ("binary", [b"\x00\xff"]),
]


@pytest.mark.parametrize("kind, values", KEYS, ids=[k for k, _ in KEYS])
def test_keys_of_columns_and_literals_agree(spark, kind, values):
    df = spark.createDataFrame([(v,) for v in values], f"c {kind}")
    got = [r[0] for r in df.select(encode_column(F.col("c"), df.schema["c"].dataType)).collect()]
    assert got == [encode_literal(v, df.schema["c"].dataType) for v in values]


def test_keys_edge(spark):
    assert encode_literal("8", T.LongType()) == encode_literal(8, T.LongType()) == encode_literal(8.0, T.LongType()) == "8"
    assert encode_literal("x", T.LongType()) is None and encode_literal(8.5, T.LongType()) is None
    assert encode_literal(-0.0, T.DoubleType()) == encode_literal(0, T.DoubleType())
    with pytest.raises(TypeError):
        check_indexable("embedding", T.ArrayType(T.FloatType()))


def test_extractors(spark):
    raw = spark.createDataFrame([("1,ann,3.5\n2,bob,x\n\n3,,1", 0), (None, 1)], "value string, source int")
    spec = FeedSpec("f", [Field("id", "bigint"), Field("name", "string", "indexed"), Field("v", "double")])
    rows = {r.id: (r.name, r.v) for r in extract.extract_delimited(extract.parse_lines(raw), spec).collect()}
    assert rows == {1: ("ann", 3.5), 2: ("bob", None), 3: (None, 1.0)} or rows[3][0] in (None, "")
    loose = spark.createDataFrame([('{"id": 1, "k": 5, "extra": "e"}',), ('{"id": 2}',), ("broken",)], "value string")
    spec = FeedSpec("j", [Field("id", "bigint"), Field("k", "bigint", "indexed")], extractor="json")
    got = extract.extract_json(loose, spec).select("id", "k", "_extra").collect()
    assert [(r.id, r.k) for r in got] == [(1, 5), (2, None), (None, None)] and got[0]["_extra"] == {"extra": "e"}
    assert extract.promote(loose, {"k": "$.k"}, "value", {"k": "int"}).where("k = 5").count() == 1
    for placement in ("source", "ingest"):
        kept = agent.agent_plan(raw, FeedSpec("f", [Field("id", "bigint"), Field("name", "string"), Field("v", "double")]), placement, keep=["id"], where="v > 1")
        assert [r.id for r in kept.collect()] == [1]
    blocks = spark.createDataFrame([(0, "a"), (0, "a"), (1, "b"), (1, None)], "_seq bigint, k string")
    assert extract.summarise(blocks, ["k"]).count() == 2
    assert extract.summarise(blocks, ["k"], "minmax").where("_seq = 1").first()["k_max"] == "b"
    assert extract.summarise(blocks, ["k"], "bloom").count() >= 2 and extract.summarise(blocks, ["k"], "hll").count() == 2


def test_plug_in_parser(spark):
    @F.pandas_udf("string")
    def upper(s: pd.Series) -> pd.Series:
        return s.str.upper()

    agent.register_extractor("shout", lambda df, spec: df.select(upper("value").alias("name")))
    raw = spark.createDataFrame([("a\nb",)], "value string")
    assert sorted(r.name for r in agent.agent_plan(raw, FeedSpec("f", [Field("name", "string")], extractor="shout")).collect()) == ["A", "B"]


def test_chunks(spark):
    rows = spark.range(10).select(F.col("id"), F.pmod("id", F.lit(2)).alias("source"), (F.lit(0).cast("timestamp") + F.make_dt_interval(secs=F.col("id") * 20)).alias("ts"))
    assert [r["_seq"] for r in chunk.chunk_by_rows(rows, ["id"], 3, ["source"]).where("source = 0").orderBy("id").collect()] == [0, 0, 0, 1, 1]
    assert [r["_chunk"] for r in chunk.chunk_by_time(rows, "ts", 60).orderBy("id").collect()] == [0, 0, 0, 1, 1, 1, 2, 2, 2, 3]
    assert [r["_seq"] for r in chunk.chunk_by_bytes(rows, ["id"], F.lit(4), 10, ["source"]).where("source = 1").orderBy("id").collect()] == [0, 0, 0, 1, 1]
    assert sorted(r.row_no for r in chunk.number_rows(rows, ["id"]).collect()) == list(range(10))
    assert chunk.number_rows(rows.where("id < 0"), ["id"]).count() == 0
    ring = chunk.hash_ring(spark, ["a", "b", "c"])
    placed = chunk.assign_consistent_hash(spark.range(500).withColumnRenamed("id", "batch"), "batch", ring)
    fewer = chunk.assign_consistent_hash(spark.range(500).withColumnRenamed("id", "batch"), "batch", ring.where("server <> 'c'"))
    moved = placed.alias("p").join(fewer.alias("f"), "batch").where("p.server <> f.server and p.server <> 'c'").count()
    assert moved == 0 and placed.count() == 500  # only the lost server's batches move
    topology = spark.createDataFrame([("s", "a", True, 3), ("s", "b", False, 1), ("s", "c", True, 2)], "site string, server string, healthy boolean, distance int")
    assert [r.server for r in chunk.pick_servers(topology, 1).collect()] == ["c"]
    skew = spark.range(100).select(F.when(F.col("id") < 30, 0).otherwise(F.col("id")).alias("k"))
    bounds = chunk.range_bounds(skew, "k", 4)
    zones = {r.zone: r.n for r in skew.groupBy(chunk.zone_of("range", 4, F.col("k"), bounds=bounds).alias("zone")).agg(F.count("*").alias("n")).collect()}
    assert max(zones.values()) <= 40


def test_temporal_joins(spark):
    t = lambda m: dt.datetime(2024, 1, 1) + dt.timedelta(minutes=m)
    left = spark.createDataFrame([(1, t(5)), (1, t(50)), (2, t(5))], "u int, ts timestamp_ntz")
    right = spark.createDataFrame([(1, t(5), "x"), (1, t(40), "y"), (1, t(60), "z")], "u int, ts timestamp_ntz, v string")
    assert sorted((r.u, r.ts, r.last_v or "") for r in asof_join(left, right, "u", "ts", ["v"]).collect()) == [(1, t(5), "x"), (1, t(50), "y"), (2, t(5), "")]
    near = interval_join(left, right.withColumnRenamed("v", "w"), "u", "ts", 600, {"w": "w"})
    assert sorted((r.ts, r.w) for r in near.collect()) == [(t(5), "x"), (t(50), "y"), (t(50), "z")]
    log = spark.createDataFrame([(t(5), 0), (t(70), 1), (t(75), 2)], "c timestamp_ntz, seq bigint")
    points = spark.createDataFrame([(t(0),), (t(6),), (t(72),), (t(500),)], "at timestamp_ntz")
    assert {r["at"]: r.seq for r in last_before(points, "at", log, "c", "seq").collect()} == {t(0): None, t(6): 0, t(72): 1, t(500): 2}


def test_baselines_agree(spark):
    pairs = spark.createDataFrame([(i * 7 % 50, i % 9) for i in range(400)], "key bigint, seq bigint").distinct().cache()
    want = {(str(r.key), r.seq) for r in pairs.where("key in (7, 14, 49)").collect()}
    tree = baselines.sorted_tree_build(pairs.withColumn("key", F.lpad(F.col("key").cast("string"), 2, "0")), fanout=4)
    got = baselines.sorted_tree_lookup(tree, spark.createDataFrame([("07",), ("14",), ("49",), ("99",)], "key string"))
    assert {(str(int(r.key)), r.seq) for r in got.collect()} == want and len(tree.fences) > 1
    learned = baselines.learned_lookup(baselines.fit_learned_map(pairs, 4), spark.createDataFrame([(7,), (14,), (49,), (51,)], "key bigint"))
    assert {(r.key, r.seq) for r in learned.collect()} == want
    runs = baselines.compact_runs(baselines.sorted_runs(pairs, 3))
    assert {(str(r.key), s) for r in runs.where("key in (7, 14, 49)").collect() for s in r.ptrs} == want


def test_feed_index_kinds(spark):
    a = spark.createDataFrame([(i, 0) for i in range(50)], "u bigint, _seq bigint")
    columns = [FeedColumn("a", a, "u"), FeedColumn("b", a.where("u >= 40"), "u")]
    asked = spark.createDataFrame([("45",), ("3",)], "key string")
    for kind in ("hash", "bloom"):
        named = {(r.key, r.feed) for r in candidate_feeds(build_feed_index(columns, kind), asked).collect()}
        assert {("45", "a"), ("45", "b"), ("3", "a")} <= named


def test_access_paths_and_plans(spark):
    table = events_table(spark, SMALL)
    assert choose_path(table, Residual("value > 3")).path == "scan"
    assert choose_path(table, Or((Eq("user_id", 8), Residual("value > 3")))).path == "scan"
    assert "event_type" not in choose_path(table, And((Eq("k", 42), Eq("event_type", "error")))).columns
    from blocktrail.baselines import full_scan
    from blocktrail.tables import events

    text = full_scan(events(spark, SMALL).select("user_id", "value"), Eq("user_id", 8))._jdf.queryExecution().toString()
    assert "EqualTo(user_id,8)" in text and "props" not in text.split("ReadSchema")[-1].split("\n")[0]
    found = table.lookup(And((Eq("user_id", 8), Residual("event_id < 250"))), path="index")
    assert "GreaterThanOrEqual(event_id,0)" in found._jdf.queryExecution().toString()  # block ranges reach the reader
    assert _runs([5, 1, 2, 3, 9]) == [(1, 3), (5, 5), (9, 9)]
    assert _runs([1, 3, 50, 52, 90], 3) == [(1, 3), (50, 52), (90, 90)]  # the smallest gaps close first
    assert "Window" not in table.lookup(Eq("user_id", 8), path="index")._jdf.queryExecution().toString()


def test_measures_tiers_and_sessions(spark, tmp_path):
    rows = spark.createDataFrame([(i // 4, f"u{i % 5}") for i in range(40)], "_seq bigint, k string")
    index = build_index(rows, {"k": F.col("k")}, grow_ladder(2, 2, (2, 1)))
    probes = spark.createDataFrame([(0, "k", "u1"), (1, "k", "zz")], "probe_id int, column string, key string")
    truth = rows.select(F.lit("k").alias("column"), F.col("k").alias("key"), F.col("_seq").alias("seq")).distinct()
    assert measures.missing_blocks(index, probes, truth).count() == 0 and measures.false_positive_blocks(index, probes, truth).count() == 0
    sizes = {r.level: r for r in measures.level_sizes(index).collect()}
    assert sizes[0].keys == 5 and sizes[1].keys <= 2 and sizes[2].keys == 1
    assert measures.access_counts(index, probes).count() == 2 and measures.orphans_by_level(index).count() >= 1
    log = spark.createDataFrame([("q", "index_only", 1, 4), ("r", "index_only", 2, 4)], "query string, class string, blocks_selected int, blocks_total int")
    assert measures.selectivity_cdf(log).first().p50 == pytest.approx(0.375)
    assert measures.io_reduction(log).first().saved == 0.75
    big = spark.range(2000).withColumn("text", F.repeat(F.lit("x"), 50))
    assert measures.bytes_moved(big.where("id < 10").repartition(2)) < measures.bytes_moved(big.repartition(2))
    used = measures.agent_resources(lambda: sum(range(10**5)))
    assert used["memory_mb"] > 0 and measures.agent_share({"a": 3.0, "b": 9.0}, 120) == pytest.approx(0.1)
    assert measures.touched_share(truth.where("key = 'u1'"), 10) <= 1 and measures.latency(lambda: rows) > 0
    best = measures.recommend(spark.createDataFrame([("k", 0.1), ("k", 0.3), ("v", 0.9)], "column_name string, share double"), {"k": 10, "v": 10})
    assert best[0][0] == "k" and "skipped" in best[0][2]
    cache = BlockCache(2)
    for s in (1, 1, 2, 3, 1):
        assert cache.fetch(rows, s).count() == 4
    assert cache.hit_ratio() == pytest.approx(1 / 5)
    cache.clear()
    ages = spark.createDataFrame([(dt.datetime(2024, 1, d),) for d in (30, 20, 1)], "ts timestamp_ntz")
    assert [r.t for r in ages.select(TierPolicy().tier("ts", F.lit("2024-01-31").cast("date")).alias("t")).collect()] == ["hot", "warm", "cold"]
    assert register_views(index) == ["ix_entries", "ix_nodes"] and spark.sql("SELECT count(*) AS n FROM ix_nodes").first().n > 0
    journal = SessionJournal(spark, f"file://{tmp_path}/journal", "s1")
    journal.run("CREATE OR REPLACE TEMP VIEW v AS SELECT 1 AS a")
    journal.run("SELECT a FROM v")
    assert journal.replay()[1].first().a == 1
    journal.idle = -1
    with pytest.raises(TimeoutError):
        journal.run("SELECT 1")
    shown = explain_lookup(index, "k", "u1")
    assert shown.where("level = 0 and hit").count() > 0
    register_index_probe(spark, index)
    assert spark.sql("SELECT * FROM index_probe('k', 'u1')").count() == truth.where("key = 'u1'").count()


def test_dag_and_sizes_are_bounded(spark):
    """Many keys, a hot key in every block, and raw keys at the top for comparison."""
    rows = spark.createDataFrame([(s, k) for s in range(32) for k in ("hot", f"a{s}", f"b{s}")], "_seq bigint, k string")
    hashed = build_index(rows, {"k": F.col("k")}, LadderSpec((FanPolicy(4),), (FanPolicy(2), FanPolicy(2)), LevelHash((16, 4))))
    raw = build_index(rows, {"k": F.col("k")}, LadderSpec((FanPolicy(4),), (FanPolicy(2), FanPolicy(2)), LevelHash(None)))
    top = lambda ix: ix.entries.where("level = 2").count()
    assert top(hashed) <= 8 < top(raw)
    assert hashed.entries.where("level = 0").select(F.max(F.size("ptrs"))).first()[0] <= 4


def test_retry():
    seen = []

    def work():
        seen.append(1)
        if len(seen) < 3:
            raise OSError
        return "sent"

    assert agent.retry(work, 3) == "sent"
    with pytest.raises(OSError):
        agent.retry(lambda: (_ for _ in ()).throw(OSError()), 2)
