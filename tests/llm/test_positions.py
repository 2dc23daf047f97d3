"""Training positions of every copy."""

from pyspark.sql import functions as F

from blocktrail.llm import mixing
from blocktrail.llm.common import table
from tests.conftest import SMALL
from tests.llm.test_native import docs


def test_every_copy_has_its_position(spark):
    rows = docs(spark, [(i, "word " * (5 + i % 7), "abc"[i % 3]) for i in range(120)])
    for whole in (False, True):
        plan = mixing.curriculum_mix(rows, whole=whole).collect()
        assert all(len(r.positions) == r.copies and r.position == (r.positions or [None])[0] for r in plan)
        assert max(r.copies for r in plan) == 2
        for source in "abc":
            own = [r for r in plan if r.source == source]
            first = [r.positions[0] for r in own if r.copies]
            second = [r.positions[1] for r in own if r.copies > 1]
            assert all(0 <= p <= 1 for p in first + second)
            assert not second or min(second) > max(first)  # the second reading starts after the first
            if second:
                assert len(set(second)) == len(second)


def test_mixing_lays_copies_in_training_order(spark):
    import corpus_pipeline as cp

    rows = table(spark, SMALL, "documents")
    plan = mixing.curriculum_mix(rows.select(*cp.COLUMNS), whole=True).where("copies > 0")
    order = [r.id for r in plan.select("id", F.explode("positions").alias("p")).orderBy("p", "id").collect()]
    parts = {}
    for r in cp.mixing(spark, rows, SMALL).withColumn("part", F.spark_partition_id()).collect():
        parts.setdefault(r.part, []).append(r.doc_id)
    assert sorted(sum(parts.values(), [])) == sorted(order)
    for ids in parts.values():
        assert ids == [i for i in order if i in set(ids)]
