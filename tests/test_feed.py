"""Stored feeds: the log protocol and its failures, consistency, upkeep, erasure, and the data source."""

import datetime as dt

import pytest
from pyspark.sql import functions as F

from blocktrail.erase import erase
from blocktrail.measures import duplicate_share, log_rate, tail_size
from blocktrail.plans.build import grow_ladder
from blocktrail.plans.predicates import And, Eq, In, Or, Residual
from blocktrail.sources.datasource import feed_view, hash_text
from blocktrail.sources.feed import Feed, InjectedFailure
from blocktrail.sources.plog import CommitConflict, ProgressLog
from blocktrail.spec import FeedSpec, Field, parse_feed
from tests.conftest import SMALL

SPEC = FeedSpec("events", [Field("event_id", "bigint"), Field("ts", "timestamp_ntz", "primary"), Field("user_id", "bigint", "indexed"), Field("event_type", "string", "indexed"), Field("value", "double")], time_partition="yyyy/MM/dd", chunk_rows=50)


@pytest.fixture(scope="module")
def events(spark):
    return spark.read.parquet(f"{SMALL}/events.parquet").drop("props").cache()


def new_feed(spark, tmp_path, spec=SPEC, **options):
    return Feed.create(spark, f"file://{tmp_path}/feed", spec, ladder=grow_ladder(3, 2, (64, 16)), **options)


def part(events, low, high):
    return events.where((F.col("event_id") >= low) & (F.col("event_id") < high))


def same(a, b):
    cols = ["event_id", "ts", "user_id", "event_type", "value"]
    return a.select(*cols).exceptAll(b.select(*cols)).count() == 0 and b.select(*cols).exceptAll(a.select(*cols)).count() == 0


def test_life_of_a_feed(spark, tmp_path, events):
    feed = new_feed(spark, tmp_path)
    feed.ingest(part(events, 0, 400), ["event_id"])
    assert feed.lag() == {0: 8} and feed.should_hydrate(every_blocks=8)
    assert feed.hydrate() == 8 and feed.hydrate() == 0
    feed.ingest(part(events, 400, 600), ["event_id"], batch_id="second")
    feed.ingest(part(events, 400, 600), ["event_id"], batch_id="second")  # known: acknowledged, not stored again
    wanted = And((Eq("user_id", 8), Eq("event_type", "error")))
    whole, old = part(events, 0, 600).where("user_id = 8 and event_type = 'error'"), part(events, 0, 400).where("user_id = 8 and event_type = 'error'")
    for path in ("auto", "index", "scan"):
        assert same(feed.lookup(wanted, path=path), whole)
        assert same(feed.lookup(wanted, "snapshot", path=path), old)
    assert same(feed.lookup(Eq("user_id", 8), "snapshot", version=3), part(events, 0, 200).where("user_id = 8"))
    with pytest.raises(ValueError):
        feed.lookup(Eq("user_id", 8), "snapshot", version=11)
    assert tail_size(feed).first().asDict() == {"blocks": 4, "rows": 200}
    assert feed.hydrate() == 4
    for p in (In("user_id", (1, 2, "8")), Or((Eq("user_id", 3), Eq("event_type", "signup"))), Or((Eq("user_id", 3), Residual("value > 50"))), Residual("user_id > 5"), Eq("user_id", -1), Eq("user_id", "no number"), And((Eq("user_id", 8), Residual("NOT (value < 10)")))):
        if p != Eq("user_id", "no number"):
            assert same(feed.lookup(p, path="index"), part(events, 0, 600).where(p.column()))
    assert all(v == 0 for v in feed.validate().values())
    feed.log.checkpoint()
    assert feed.log.head() == 11 and feed.log.entries().count() == 12
    feed.ingest(part(events, 600, 650), ["event_id"], sync=True)
    assert feed.lag() == {0: 0} and feed.table().blocks.count() == 650
    again = Feed.open(spark, feed.root, ladder=feed.ladder)
    assert same(again.lookup(Eq("user_id", 8)), part(events, 0, 650).where("user_id = 8"))
    assert again.stats().first()["blocks"] == 13
    assert {r.level_mark for r in again.marks().where("level = 0").collect()} == {12}


def test_failures(spark, tmp_path, events):
    feed = new_feed(spark, tmp_path)
    feed.ingest(part(events, 0, 100), ["event_id"])
    with pytest.raises(InjectedFailure):
        feed.ingest(part(events, 100, 200), ["event_id"], fail_at="data")
    with pytest.raises(InjectedFailure):
        feed.ingest(part(events, 100, 200), ["event_id"], fail_at="log")
    assert feed.read_committed_view().count() == 100  # data without a log entry is invisible
    with pytest.raises(InjectedFailure):
        feed.ingest(part(events, 100, 200), ["event_id"], fail_at="ack")
    feed.ingest(part(events, 100, 200), ["event_id"])  # the caller did not hear and sends again
    rows = feed.read_committed_view()
    assert rows.count() == 300 and duplicate_share(rows, ["event_id"]) == pytest.approx(1 / 3)
    assert feed.lookup(Residual("true"), dedup_on=["event_id"]).count() == 200
    assert feed.vacuum()["data"] == 1 and feed.read_committed_view().count() == 300


def test_log(spark, tmp_path):
    log = ProgressLog(spark, f"file://{tmp_path}", parts=2)
    handle = {"uri": "u", "filename": "f", "start_offset": 0, "length": 1, "n_rows": 1}
    for p in (0, 1, 1):
        log.commit([handle | {"seq": log.next_numbers(1, p)[0]}], f"b{p}", p)
    assert log.heads() == {0: 0, 1: 3}
    assert sorted(r.seq for r in log.entries().collect()) == [0, 1, 3]
    assert sorted(r.seq for r in log.tail({0: 0, 1: 1}).collect()) == [3]
    with pytest.raises(CommitConflict):
        log.commit([handle | {"seq": 0}], "x", 0)
    assert log.version_at(dt.datetime.now() + dt.timedelta(days=1)) == {0: 0, 1: 3}
    assert log_rate(log, 0.3)["writes"] > 0
    slow = ProgressLog(spark, f"file://{tmp_path}/slow", backend="locked_file", mode="intent_first")
    slow.intend("b", {"blocks": 1})
    slow.commit([handle | {"seq": 0}], "b")
    assert slow.head() == 0 and slow.files.names("intent")


def test_two_log_parts(spark, tmp_path, events):
    spec = FeedSpec("events", SPEC.fields, chunk_rows=50, log_parts=2)
    feed = new_feed(spark, tmp_path, spec)
    feed.ingest(part(events, 0, 200), ["event_id"], part=0)
    feed.hydrate()
    feed.ingest(part(events, 200, 300), ["event_id"], part=1)
    assert same(feed.lookup(Eq("user_id", 8), path="index"), part(events, 0, 300).where("user_id = 8"))
    assert same(feed.lookup(Eq("user_id", 8), "snapshot", path="index"), part(events, 0, 200).where("user_id = 8"))
    feed.hydrate()
    assert same(feed.lookup(Eq("user_id", 8), "snapshot", path="index"), part(events, 0, 300).where("user_id = 8"))


def test_erasure_and_retention(spark, tmp_path, events):
    feed = new_feed(spark, tmp_path)
    feed.ingest(part(events, 0, 300), ["event_id"])
    feed.hydrate()
    gone = spark.createDataFrame([(3,), (8,)], "user_id bigint")
    done = erase(feed, gone, "user_id")
    left = part(events, 0, 300).where("user_id not in (3, 8)")
    assert done["rows"] == 300 - left.count() and same(feed.table().blocks, left)
    assert feed.lookup(In("user_id", (3, 8)), path="index").count() == 0
    assert same(feed.lookup(Eq("user_id", 5), path="index"), left.where("user_id = 5"))
    assert erase(feed, gone, "user_id") == {"blocks": 0, "rows": 0}
    days = sorted({r.ts.strftime("%Y-%m-%d") for r in left.select("ts").collect()})
    assert feed.expire(days[len(days) // 2]) > 0
    assert feed.vacuum(keep_generations=1)["generations"] >= 1
    assert feed.lookup(Eq("user_id", 5)).count() <= left.where("user_id = 5").count()


def test_data_source(spark, tmp_path, events):
    feed = new_feed(spark, tmp_path)
    feed.ingest(part(events, 0, 400), ["event_id"])
    feed.hydrate()
    feed.ingest(part(events, 400, 500), ["event_id"])
    view = feed_view(spark, feed, "ev")
    whole = part(events, 0, 500)
    for text in ("user_id = 8", "user_id IN (1, 8)", "user_id = 8 AND event_type = 'error'", "user_id = 8 OR value > 90", "value > 50", "user_id = -1"):
        assert same(spark.sql(f"SELECT * FROM {view} WHERE {text}"), whole.where(text)), text
    feed_view(spark, feed, "ev_old", "snapshot")
    assert same(spark.sql("SELECT * FROM ev_old WHERE user_id = 8"), part(events, 0, 400).where("user_id = 8"))


def test_hash_text_follows_columns(spark):
    from blocktrail.functions.hashing import LevelHash

    for family, moduli in (("xxhash64", (1 << 16, 100)), ("md5", (64, 16)), ("xxhash64", None)):
        h = LevelHash(moduli, family)
        rows = spark.createDataFrame([(k,) for k in ("8", "", "ä", "2024-01-01")], "k string").select("k", h.key_at(F.col("k"), 1).alias("a"), h.key_at(F.col("k"), 2).alias("b")).collect()
        for r in rows:
            assert (r.a, r.b) == (hash_text(r.k, 1, list(moduli) if moduli else None, family), hash_text(r.k, 2, list(moduli) if moduli else None, family))


def test_feed_definitions(spark):
    spec = parse_feed("FEED logs READS '/in/*.txt' CSV ';' (at timestamp PRIMARY, user_id bigint INDEXED, k bigint INDEXED FROM 'props:$.k', price decimal(10,2)) WRITES '/out' BY 'yyyy/MM/dd/HH' CHUNK 1 MINUTE ZONES 4 HASH user_id LOGS 3")
    assert (spec.primary.name, [f.name for f in spec.indexed], spec.delimiter, spec.chunk_seconds, spec.zone, spec.log_parts) == ("at", ["user_id", "k"], ";", 60, ("hash", "user_id", 4), 3)
    assert FeedSpec.from_json(spec.to_json()) == spec
    with pytest.raises(TypeError):
        FeedSpec("e", [Field("v", "array<float>", "indexed")])
    for bad in ("FEED x (a int)", "FEED x READS 'y' (a int, a int)", "FEED x READS 'y' (a"):
        with pytest.raises(ValueError):
            parse_feed(bad)
