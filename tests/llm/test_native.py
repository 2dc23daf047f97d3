"""Line dedup, Hilbert sharding and curriculum mixing: against SQL and brute force, on planted and awkward rows."""

import hashlib
import zlib
from collections import Counter

import duckdb
import pytest
from pyspark.sql import functions as F

from blocktrail.llm import hilbert, line_dedup, mixing
from blocktrail.llm.common import table
from tests.conftest import SMALL

DOCS = "doc_id bigint, text string, lang string, source string, n_chars bigint, shard string, sorted_at string, id string"


def docs(spark, rows):
    return spark.createDataFrame([(i, t, "en", s, None, "x", "y", "z") for i, t, s in rows], DOCS)


AWKWARD = [(1, None, "a"), (2, "", None), (3, "A long common line\n  a LONG common line \nshort\nunique line one", "a"), (4, "a long common line\nshort\n\n", "b"), (5, "a long common line\tx", "b"), (7, "x" * 300_000 + "\nÄhnlich lange Zeile", "hot"), (8, "ähnlich lange Zeile\nÄhnlich lange Zeile", "hot"), (4, "a long common line\nshort\n\n", "b"), (None, "a long common line", None)]


def test_lines(spark):
    got = {(r.id, r.kept): (r.n_lines, r.n_dropped) for r in line_dedup.dedup_lines(docs(spark, AWKWARD)).collect()}
    assert got[1, ""] == (1, 0) and got[2, ""] == (1, 0)
    assert got[3, AWKWARD[2][1]] == (4, 0)  # the smallest id keeps all its lines
    assert got[4, "short\n\n"] == (4, 1)
    assert got[5, "a long common line\tx"] == (1, 0)
    assert got[8, "ähnlich lange Zeile"] == (2, 1)  # only A-Z are lower-cased
    assert got[None, "a long common line"] == (1, 0)
    assert line_dedup.dedup_lines(docs(spark, [])).count() == 0
    twice = line_dedup.dedup_lines(docs(spark, AWKWARD), most_docs=2, keep_first=False)
    assert {r.id: r.n_dropped for r in twice.where("id in (3, 4)").collect()} == {3: 0, 4: 0}


def test_line_digest_against_sql(spark):
    c = duckdb.connect()
    c.sql(f"CREATE VIEW documents AS SELECT * FROM '{SMALL}/documents.parquet'")
    want = {r[0]: r[1:] for r in c.sql(line_dedup.LINES_SQL).fetchall()}
    got = {r.doc_id: (r.n_lines, r.n_dropped, r.kept_sha256) for r in line_dedup.line_digest(table(spark, SMALL, "documents")).collect()}
    assert got == want
    assert line_dedup.line_digest(docs(spark, [(1, None, "a")])).first().kept_sha256 == hashlib.sha256(b"").hexdigest()


@pytest.mark.parametrize("dims, bits", [(2, 3), (3, 2), (4, 1)])
def test_curve_is_hilberts(spark, dims, bits):
    """It visits every cell once, and neighbours on the curve share a face."""
    cells = spark.range(1 << (dims * bits)).select(*[F.expr(f"(id div {1 << (bits * d)}) % {1 << bits}").alias(f"c{d}") for d in range(dims)])
    rows = cells.select("*", hilbert.hilbert_index([F.col(f"c{d}") for d in range(dims)], bits).alias("h")).orderBy("h").collect()
    assert [r.h for r in rows] == list(range(1 << (dims * bits)))
    for a, b in zip(rows, rows[1:]):
        assert sum(abs(a[d] - b[d]) for d in range(dims)) == 1


def test_shards(spark):
    got = hilbert.shard_digest(table(spark, SMALL, "documents")).collect()
    text = {r.doc_id: r.text for r in table(spark, SMALL, "documents").collect()}
    counts = Counter(r.shard for r in got)
    assert set(counts) <= set(range(24)) and max(counts.values()) - min(counts.values()) <= 1
    for s, n in counts.items():
        assert sorted(r.slot for r in got if r.shard == s) == list(range(n))
    for r in got:
        raw = text[r.doc_id].encode()
        assert (r["size"], r.text_crc32, r.law, r.grown_shard) == (len(raw) + 8, zlib.crc32(raw), "rows", None)
    again = {(r.doc_id, r.shard, r.slot) for r in hilbert.shard_digest(table(spark, SMALL, "documents").repartition(7)).collect()}
    assert again == {(r.doc_id, r.shard, r.slot) for r in got}


def test_shards_prune_and_edge_rows(spark):
    rows = docs(spark, AWKWARD + [(100 + i, "same text", f"s{i % 3}") for i in range(90)])
    out = hilbert.hilbert_shards(rows, 6, F.length(F.coalesce("text", F.lit(""))), [F.col("doc_id")])
    assert out.count() == rows.count() and set(out.columns) == {*rows.columns, "curve_index", "shard", "slot"} - {"sorted_at"}
    assert hilbert.hilbert_shards(docs(spark, []), 6, F.lit(0), [F.col("doc_id")]).count() == 0
    wide = out.groupBy("shard").agg(F.count_distinct("source").alias("n")).agg(F.avg("n")).first()[0]
    assert wide < 4  # a shard holds few of the sources
    assert hilbert.shard_digest(docs(spark, [(1, None, None)])).first()["size"] == 8


def test_mix_against_sql_and_limits(spark):
    c = duckdb.connect()
    c.sql(f"CREATE VIEW documents AS SELECT * FROM '{SMALL}/documents.parquet'")
    want = sorted(c.sql(mixing.MIX_SQL).fetchall())
    got = sorted(tuple(r) for r in mixing.mix_digest(table(spark, SMALL, "documents")).collect())
    assert [r[:3] + r[4:] for r in got] == [r[:3] + r[4:] for r in want]  # positions too
    assert all(a[3] == pytest.approx(b[3], rel=1e-12) for a, b in zip(got, want))
    assert all(0 <= taken <= 2 * size for _, size, _, _, taken, _, _ in got)
    assert all((r[5] is None) >= (r[6] is None) - 1 and (r[6] is None or r[5] < r[6] <= 1) for r in got) and sum(r[6] is not None for r in got) > 50


def test_targets_by_rounds(spark):
    """The closed form against sharing again and again."""
    sizes = {"a": 10, "b": 1000, "c": 400, "d": 3, "e": 900, None: 50}
    frame = spark.createDataFrame([(f"s{k}", k, v) for k, v in sizes.items()], "skey string, source string, source_size bigint")
    got = {r.source: r.target for r in mixing.targets(frame).collect()}
    order = sorted((k for k in sizes if k is not None)) + [None]
    weight = {k: (5, 2, 1)[i % 3] for i, k in enumerate(order)}
    total, capped = 1.5 * sum(sizes.values()), {}
    while True:
        free = [k for k in order if k not in capped]
        left = total - sum(capped.values())
        want = {k: left * weight[k] / sum(weight[j] for j in free) for k in free} | capped
        over = [k for k in free if want[k] > 2 * sizes[k]]
        if not over:
            break
        capped |= {k: 2.0 * sizes[k] for k in over}
    assert got == pytest.approx(want)


def test_mix_edge_rows(spark):
    plan = {(r.id, r.source): r for r in mixing.curriculum_mix(docs(spark, AWKWARD)).collect()}
    assert plan[1, "a"]["size"] == 0 and plan[2, None]["taken"] == 0
    per = {}
    for r in mixing.curriculum_mix(docs(spark, AWKWARD)).collect():
        per.setdefault(r.source, [0, r.target])[0] += r.taken
        assert r.position is None or 0 <= r.position <= 1
    for taken, target in per.values():
        assert taken == round(target)
    assert mixing.curriculum_mix(docs(spark, [])).count() == 0
    whole = mixing.curriculum_mix(docs(spark, [(i, "w " * (i + 1), "abc"[i % 3]) for i in range(60)]), whole=True).collect()
    for s in "abc":
        own = [r for r in whole if r.source == s]
        assert abs(sum(r.taken for r in own) - own[0].target) <= max(r["size"] for r in own)
        assert all(r.taken == r["size"] * r.copies for r in own)


def test_schedule_moves_sources_in_time(spark):
    """With a falling and a rising schedule the falling source's words come earlier."""
    rows = docs(spark, [(i, "word " * 50, "early" if i % 2 else "late") for i in range(400)])
    plan = mixing.curriculum_mix(rows, weights=(1, 1), schedules=((4.0, 1.0), (1.0, 4.0)), share=1.0).where("copies > 0")
    mean = {r.source: r.p for r in plan.groupBy("source").agg(F.avg("position").alias("p")).collect()}
    assert mean["early"] < 0.4 < 0.6 < mean["late"]
    placed = [r.position for r in plan.collect()]
    assert placed == sorted(placed)
