"""Clashing names, very long texts, ties and repeated rows of the operators on texts; recall of item windows at scale."""

import pickle
import random
from collections import Counter

import numpy as np
import pytest

from blocktrail.llm import decontaminate, knn_quality, licenses, line_dedup, pii, quality_rules, simhash
from blocktrail.llm.common import scratch_scope, table
from tests.conftest import SMALL
from tests.llm.test_native import docs
from tests.llm.test_text import edited, prose

LONG = "word " * 400_000 + "\n" + "lorem ipsum dolor sit amet consectetur " * 20_000


@pytest.fixture(scope="module")
def clashing(spark):
    """Extra columns under the names that the operators use themselves, null and repeated rows, one very long text."""
    rows = [(1, LONG, "a"), (2, None, "a"), (2, None, "a"), (3, "", None), (4, prose(80, random.Random(1)), "b"), (4, prose(80, random.Random(1)), "b"), (None, "a few words of nobody", "b")]
    names = {"lang": "fp", "shard": "t", "sorted_at": "kept", "id": "score", "n_chars": "y"}
    return docs(spark, rows).withColumnsRenamed(names)


def test_operators_take_clashing_columns_and_long_texts(spark, clashing):
    labels = table(spark, SMALL, "labels")
    known = table(spark, SMALL, "documents")
    model = quality_rules.train(known, labels)
    bench = spark.createDataFrame([(1, prose(40, random.Random(7))), (2, "lorem ipsum dolor sit amet consectetur " * 5), (3, None)], "item_id bigint, text string")
    assert simhash.simhash_components(clashing).count() == 7
    assert {(r.id, r.n_lines) for r in line_dedup.dedup_lines(clashing).collect()} == {(1, 2), (2, 1), (3, 1), (4, 1), (None, 1)}
    scored = {r.id: r for r in quality_rules.score_rules(clashing, model).collect()}
    assert scored[1].n_words == 520_000 and scored[1].base_failed and scored[2].base_failed and not scored[2].kept
    assert quality_rules.keep_good(clashing, model).columns == clashing.columns
    voted = knn_quality.score_quality(clashing, labels)
    assert voted.count() == 7 and voted.where("score between 0 and 1").count() == 7
    assert pii.find_private(clashing).where("spans = ''").count() == 7
    assert licenses.scan_licenses(clashing).count() == 0
    assert {(r.doc_id, r.item_id) for r in decontaminate.contaminated(clashing, bench).collect()} == {(1, 2)}
    left = decontaminate.drop_contaminated(clashing, bench)
    assert left.count() == 6 and left.columns == clashing.columns
    renamed = clashing.withColumnsRenamed({"doc_id": "key", "text": "body"})
    assert decontaminate.contaminated(renamed, bench, id_col="key", text_col="body").count() == 1
    assert decontaminate.drop_contaminated(renamed, bench, text_col="body").count() == 6
    assert quality_rules.keep_good(renamed, model, text_col="body").columns == renamed.columns


def test_votes_break_ties_by_row():
    near = np.array([[1.0, 0.0], [1.0, 0.0], [1.0, 0.0], [0.0, 1.0]], dtype=np.float32)
    y = np.array([1, 0, 0, 1], dtype=np.float32)
    x, idf, axes = np.array([[1.0, 0.0]], dtype=np.float32), np.ones(2, np.float32), np.eye(2, dtype=np.float32)
    for k, share in ((1, 1.0), (2, 0.5), (3, 1 / 3)):
        assert knn_quality.vote(x, idf, axes, near, y, k)[0] == pytest.approx(share)
    r = np.random.default_rng(3)
    near, y, x = r.standard_normal((60, 8)).astype(np.float32), r.integers(0, 2, 60).astype(np.float32), r.standard_normal((30, 8)).astype(np.float32)
    near /= np.linalg.norm(near, axis=1, keepdims=True)
    got = knn_quality.vote(x, np.ones(8, np.float32), np.eye(8, dtype=np.float32), near, y, 9)
    for i in range(30):  # by hand
        cosine = x[i] / np.linalg.norm(x[i]) @ near.T
        top = sorted(range(60), key=lambda j: (-cosine[j], j))[:9]
        weight = np.clip(cosine[top], 0, None) ** 4
        assert got[i] == pytest.approx((weight * y[top]).sum() / weight.sum(), rel=1e-4)


@pytest.mark.parametrize("seed", [1, 2, 3])
def test_item_windows_recall_at_the_edge(seed):
    """Windows just at the similarity, over 600 items: hardly any lies beyond the radius."""
    r = random.Random(seed)
    items = [(i, prose(r.choice([20, 30, 45, 60]), r).encode()) for i in range(600)]
    index = decontaminate.Benchmark.of(items, 5, 0.8, decontaminate.RADIUS)
    truth = found = 0
    for _ in range(400):
        i, item = r.choice(items)
        text = f"{prose(12, r)} {edited(item.decode(), r.choice([1, 1, 2]), r)} {prose(12, r)}".encode()
        codes = decontaminate.shingle_codes(decontaminate.word_codes(text))
        target = Counter(decontaminate.shingle_codes(decontaminate.word_codes(item)).tolist())
        size = sum(target.values())
        best = max(decontaminate.weighted_jaccard(Counter(codes[p : p + size].tolist()), target) for p in range(len(codes) - size + 1))
        if best >= 0.8:
            truth += 1
            found += i in {h[0] for h in index.hits(text)}
    assert truth > 50 and found >= 0.99 * truth


def test_a_broadcast_index_is_as_large_as_it_says():
    r = random.Random(4)
    for n in (1, 50, 800):
        items = [(i, prose(r.choice([12, 40, 200]), r).encode()) for i in range(n)]
        held = len(pickle.dumps(decontaminate.Benchmark.of(items, 5, 0.8, decontaminate.RADIUS)))
        assert held <= sum(decontaminate.item_bytes(t) for _, t in items) + 4096
    assert decontaminate.item_bytes(b"") < 4096


def test_calibration_is_of_probabilities(spark):
    """On rows the model has not seen, mean probability and share of label 1 agree, and good rows score higher."""
    sf = "/root/testdata/sf0.01"
    known, labels = table(spark, sf, "documents"), table(spark, sf, "labels")
    told = labels.where("doc_id % 2 = 0")
    model = quality_rules.train(known, told)
    got = quality_rules.score_rules(known, model).join(labels.where("doc_id % 2 = 1").withColumnRenamed("doc_id", "id"), "id").where("not base_failed").toPandas()
    assert abs(got.probability.mean() - got.quality.mean()) < 0.12
    assert got[got.quality == 1].probability.mean() > got[got.quality == 0].probability.mean() + 0.3
    assert ((got.probability >= 0.5) == (got.quality == 1)).mean() >= 0.9


def test_scratch_goes_with_its_scope(spark):
    rows = docs(spark, [(i, f"some words {i}", "s") for i in range(20)])
    with scratch_scope(spark) as keep:
        out = keep(simhash.simhash_components(rows), "result")
    assert out.count() == 20
    import os

    with scratch_scope(spark):
        step = simhash.materialise(rows, "gone-later")
        path = step.inputFiles()[0].replace("file://", "")
        assert os.path.exists(path)
    assert not os.path.exists(path)
