"""Crashes and races of log and replacement, erasure down to the files, packing, tiers, retention, and measured runs."""

import json

import pytest
from pyspark.sql import functions as F

from blocktrail import baselines, measures
from blocktrail.erase import erase
from blocktrail.feeds import FeedColumn, build_feed_index, feeds_containing
from blocktrail.plans.build import grow_ladder
from blocktrail.plans.predicates import Eq, In
from blocktrail.sources.feed import Feed, InjectedFailure
from blocktrail.sources.plog import CommitConflict, ProgressLog
from blocktrail.spec import FeedSpec, Field
from blocktrail.tier import TierPolicy
from tests.conftest import SMALL

SPEC = FeedSpec("events", [Field("event_id", "bigint"), Field("ts", "timestamp_ntz", "primary"), Field("user_id", "bigint", "indexed"), Field("event_type", "string", "indexed"), Field("value", "double")], time_partition="yyyy/MM/dd", chunk_rows=50)
HANDLE = {"uri": "u", "filename": "f", "start_offset": 0, "length": 1, "n_rows": 1}


@pytest.fixture(scope="module")
def events(spark):
    return spark.read.parquet(f"{SMALL}/events.parquet").drop("props").cache()


def new_feed(spark, tmp_path, spec=SPEC, **options):
    return Feed.create(spark, f"file://{tmp_path}/feed", spec, ladder=grow_ladder(3, 2, (64, 16)), **options)


def same(a, b):
    cols = ["event_id", "user_id", "event_type", "value"]
    return a.select(*cols).exceptAll(b.select(*cols)).count() == 0 and b.select(*cols).exceptAll(a.select(*cols)).count() == 0


def numbers(log):
    return sorted(r.seq for r in log.entries().select("seq").collect())


def put(log, n, part=0, batch="b"):
    log.commit([HANDLE | {"seq": s} for s in log.next_numbers(n, part)], batch, part)


def test_two_writers_of_one_number(spark, tmp_path):
    """A long and a short batch from the same head: one wins, whatever its length."""
    a, b = (ProgressLog(spark, f"file://{tmp_path}") for _ in range(2))
    first, second = ([HANDLE | {"seq": s} for s in log.next_numbers(n)] for log, n in ((a, 5), (b, 2)))
    b._create = lambda part, start, lines: b.files.create(b._file(part, start), "\n".join(lines) + "\n") or (_ for _ in ()).throw(CommitConflict("taken"))  # as if it had not looked at the head
    a.commit(first, "a")
    with pytest.raises(CommitConflict):
        b.commit(second, "b")
    assert numbers(a) == [0, 1, 2, 3, 4]


@pytest.mark.parametrize("crash", [None, "publish", "delete"])
def test_checkpoints(spark, tmp_path, crash):
    log = ProgressLog(spark, f"file://{tmp_path}", parts=2)
    put(log, 3), put(log, 2, 1), put(log, 1)
    if crash:
        with pytest.raises(RuntimeError):
            log.checkpoint(fail_at=crash)
        assert len(numbers(log)) == 6 == len(set(numbers(log)))
    log.checkpoint()
    assert len(numbers(log)) == 6 == len(set(numbers(log))) and log.heads() == {0: 6, 1: 3}
    put(log, 2, 0, "late")
    assert log.heads()[0] == 10 and len(numbers(log)) == 8
    log.checkpoint()
    log.checkpoint()
    assert len(numbers(log)) == 8 == len(set(numbers(log))) and not log.checkpoint()


def test_commit_during_a_checkpoint(spark, tmp_path, monkeypatch):
    """What lands after the listing stays a file past the published heads."""
    log, other = (ProgressLog(spark, f"file://{tmp_path}") for _ in range(2))
    put(log, 2)
    listed = log._fresh

    def slow(kept):
        out = listed(kept)
        monkeypatch.setattr(log, "_fresh", listed)
        put(other, 3, batch="between")
        return out

    monkeypatch.setattr(log, "_fresh", slow)
    log.checkpoint()
    assert numbers(log) == [0, 1, 2, 3, 4] and log.head() == 4
    log.checkpoint()
    assert numbers(ProgressLog(spark, f"file://{tmp_path}")) == [0, 1, 2, 3, 4]


def test_batches_are_known_without_the_log(spark, tmp_path, events):
    feed = new_feed(spark, tmp_path)
    feed.ingest(events.where("event_id < 100"), ["event_id"], batch_id="one")
    assert feed.log.known("one") and not feed.log.known("two")
    with pytest.raises(InjectedFailure):
        feed.ingest(events.where("event_id >= 100 and event_id < 200"), ["event_id"], batch_id="two", fail_at="log")
    assert not feed.log.known("two")
    for _ in range(3):
        feed.log.checkpoint()
        feed.ingest(events.where("event_id >= 100 and event_id < 200"), ["event_id"], batch_id="two")
    assert feed.log.known("one") and feed.log.known("two") and feed.table().blocks.count() == 200
    assert feed.handles().where("n_bytes > 0 and first_at <= last_at").count() == 4


def test_erasure_survives_a_crash_and_reaches_the_files(spark, tmp_path, events):
    whole = events.where("event_id < 300")
    feed = new_feed(spark, tmp_path)
    feed.ingest(whole, ["event_id"], sync=True)
    gone = spark.createDataFrame([(3,), (8,)], "user_id bigint")
    with pytest.raises(InjectedFailure):
        erase(feed, gone, "user_id", fail_at="publish")
    assert same(feed.table().blocks, whole)  # new rows are logged, but nobody sees both
    feed.hydrate()
    assert same(feed.lookup(Eq("user_id", 8), path="index"), whole.where("user_id = 8"))
    left = whole.where("user_id not in (3, 8)")
    done = erase(feed, gone, "user_id")
    assert done["rows"] == 300 - left.count() and same(feed.table().blocks, left)
    assert erase(feed, gone, "user_id") == {"blocks": 0, "rows": 0}
    for user in (3, 5, 8):
        assert same(feed.lookup(Eq("user_id", user), path="index"), left.where(f"user_id = {user}"))
    assert feed.vacuum(keep_generations=1)["purged"] >= 1
    assert same(feed.table().blocks, left) and all(v == 0 for v in feed.validate().values())
    for user in (3, 5, 8):
        assert same(feed.lookup(Eq("user_id", user), path="index"), left.where(f"user_id = {user}"))
    stored = spark.read.option("recursiveFileLookup", "true").parquet(f"{feed.root}/data")
    assert stored.where("user_id in (3, 8)").count() == 0 and stored.count() == left.count()
    for p in feed.files.names("index"):
        if p.startswith(("seg=", "pairs", "touched", "step")):
            held = spark.read.parquet(f"{feed.root}/index/{p}")
            keyed = held.where("key in ('3', '8') and column = 'user_id' and level = 0") if "key" in held.columns else held.limit(0)
            assert keyed.count() == 0
    assert not feed.files.names("aside")
    feed.ingest(events.where("event_id >= 300 and event_id < 350"), ["event_id"], sync=True)
    assert same(feed.lookup(In("user_id", (3, 5)), path="index"), left.where("user_id = 5").unionByName(events.where("event_id >= 300 and event_id < 350 and user_id in (3, 5)")))
    assert {r.level_mark for r in feed.marks().where("level = 0").collect()} == {feed.log.head()}


def test_many_tombstones_come_as_a_table(spark, tmp_path, events, monkeypatch):
    from blocktrail.sources import feed as module

    feed = new_feed(spark, tmp_path)
    feed.ingest(events.where("event_id < 300"), ["event_id"], sync=True)
    days = sorted(r.d for r in events.where("event_id < 300").select(F.date_format("ts", "yyyy-MM-dd").alias("d")).distinct().collect())
    n = feed.expire(days[len(days) // 2])
    want = feed.table().blocks.count()
    feed._known.clear()
    monkeypatch.setattr(module, "FEW", 0)
    assert n > 0 and feed.table().blocks.count() == want < 300


def test_packing_and_tiers(spark, tmp_path, events):
    feed = new_feed(spark, tmp_path)
    for i in range(4):
        feed.ingest(events.where(f"event_id >= {i * 100} and event_id < {i * 100 + 100}"), ["event_id"])
    feed.hydrate()
    whole = events.where("event_id < 400")
    before = feed.handles().select("uri").distinct().count()
    assert feed.coalesce() == before == 4 and feed.handles().select("uri").distinct().count() == 1
    assert same(feed.table().blocks, whole) and same(feed.lookup(Eq("user_id", 8), path="index"), whole.where("user_id = 8"))
    assert feed.coalesce() == 0
    assert feed.retier(TierPolicy(2, 14), "2024-12-31") == 1 and feed.retier(TierPolicy(2, 14), "2024-12-31") == 0
    assert feed.handles().where("uri like '%/batch=cold-%'").count() == 8
    assert same(feed.lookup(Eq("user_id", 8), path="index"), whole.where("user_id = 8"))
    feed.vacuum(keep_generations=1)
    assert len(feed.store.attempts()) == 1 and same(feed.table().blocks, whole)


def test_streams_are_searched_by_their_indexes_without_a_cap(spark, tmp_path, events):
    from blocktrail.tables import events_table

    table = events_table(spark, SMALL)
    columns = [FeedColumn(f"f{i}", table.blocks.where(F.lit(i % 2 == 0)), "user_id", table=table if i % 2 == 0 else None) for i in range(4)]
    index = build_feed_index(columns)
    want = table.blocks.where("user_id in (3, 8)")
    got = {r.feed: (r.n, r.blocks) for r in feeds_containing(index, columns, [3, 8]).collect()}
    assert got == {f: (want.count(), want.select("_seq").distinct().count()) for f in ("f0", "f2")}
    assert feeds_containing(index, columns, [-5]).count() == 0


def test_measured_runs(spark, tmp_path, events):
    spec = FeedSpec("raw", [Field("event_id", "bigint"), Field("user_id", "bigint", "indexed"), Field("event_type", "string")], chunk_rows=100)
    feed = Feed.create(spark, f"file://{tmp_path}/feed", spec, ladder=grow_ladder(2, 1, (64,)))
    raw = events.where("event_id < 500").select(F.concat_ws(",", "event_id", "user_id", "event_type").alias("value"))
    stages = measures.agent_stages(feed, raw, ["event_id"])
    assert set(stages) == {"processing", "serialising", "upload", "retry"} and all(v >= 0 for v in stages.values()) and stages["retry"] > 0
    assert 0 < measures.agent_share(stages, 120) < 1
    assert feed.table().blocks.count() == 500  # the failed upload left nothing that is read
    from blocktrail.agent import agent_plan

    used = measures.agent_resources(agent_plan(raw, spec))
    assert used["rows"] == 500 and used["cpu_seconds"] > 0 and used["memory_mb"] > 0
    feed.hydrate()
    print_ = measures.footprint(feed, Eq("user_id", 8))
    assert 0 < print_["blocks_selected"] <= print_["blocks_total"] == 5 and print_["rows_total"] == 500 and 0 < print_["bytes_selected"] <= print_["bytes_total"]
    log = spark.createDataFrame([print_ | {"query": "q", "class": "index_only"}])
    shares = measures.selectivity(log).first()
    assert shares.share == shares.row_share and 0 < shares.byte_share <= 1
    cost = measures.cost_of(feed, feed.table().blocks.groupBy("user_id").count())
    assert cost["cost"] > 0 and cost["bytes_stored"] > 0 and cost["bytes_moved"] > 0
    times = measures.commit_overhead(feed, events.where("event_id < 100"), ["event_id"])
    assert times["data"] > 0 and times["log"] > 0
    batch, path = baselines.ingest_with_tuple_index(feed, events.where("event_id >= 500 and event_id < 700"), ["event_id"], ["user_id", "event_type"], "event_id")
    assert spark.read.parquet(path).count() == 400 and feed.log.known(batch)
    rows = events.where("event_id >= 500 and event_id < 700")
    assert baselines.tuple_lookup(spark, [path], rows, "user_id", 8, "event_id").count() == rows.where("user_id = 8").count()
    with measures.recorded() as asked:
        feed.lookup(Eq("user_id", 8))
        feed.lookup(In("user_id", (1, 2)))
    assert asked == [("q0", "raw", "user_id"), ("q1", "raw", "user_id")]


def test_approximate_cardinalities(spark):
    from blocktrail import surface, workloads

    assert surface

    exact = {(r.feed, r.column_name): r.n for r in workloads.QUERIES["column_cardinalities"](spark, SMALL).collect()}
    near = {(r.feed, r.column_name): r.n for r in workloads.QUERIES["column_cardinalities_approx"](spark, SMALL).collect()}
    assert exact.keys() == near.keys() and all(abs(near[k] - n) <= 0.15 * n + 1 for k, n in exact.items())


def test_generations_tell_all(spark, tmp_path, events):
    """A feed opened anew knows what the generation file says, and nothing else."""
    feed = new_feed(spark, tmp_path)
    feed.ingest(events.where("event_id < 200"), ["event_id"], sync=True)
    feed.add_blooms()
    told = json.loads(feed.files.read(f"index/_gen/{feed._generations()[-1]}"))
    assert {"segments", "manifests", "waiting", "stats", "blooms", "offsets", "gone", "replaced", "placed", "bounds"} <= told.keys()
    again = Feed.open(spark, feed.root, ladder=feed.ladder)
    assert same(again.lookup(Eq("user_id", 8), orphan_rule="bloom", path="index"), events.where("event_id < 200 and user_id = 8"))
    with pytest.raises(CommitConflict):
        again._publish(feed._state("000000.json"), purged=0)
