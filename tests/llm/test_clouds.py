"""Near copies against all pairs: clouds of many, and rows that repeat an id."""

import random

import numpy as np
import pytest

from blocktrail.llm import near_copies
from blocktrail.llm.simhash import hashes, shingles
from tests.llm.test_native import docs
from tests.llm.test_text import edited, prose


def groups_of(texts, similarity=0.8):
    """The root of each text by all pairs of 5-word shingle sets."""
    sets = [np.unique(hashes(shingles(t.encode().lower().split(), 5)).view(">u8").astype(np.uint64).ravel()) for t in texts]
    codes = np.unique(np.concatenate(sets), return_inverse=True)[1]
    ends = np.cumsum([0, *map(len, sets)])
    held = np.zeros((len(sets), codes.max() + 1), dtype=np.float32)
    for i, (a, b) in enumerate(zip(ends, ends[1:])):
        held[i, codes[a:b]] = 1
    both, n = held @ held.T, np.array([len(s) for s in sets])
    like = both >= similarity * (n[:, None] + n - both) - 1e-6
    root = list(range(len(sets)))

    def top(i):
        while root[i] != i:
            root[i] = root[root[i]]
            i = root[i]
        return i

    for i, j in zip(*np.nonzero(np.tril(like, -1))):
        a, b = sorted((top(int(i)), top(int(j))))
        root[b] = a
    return [top(i) for i in range(len(sets))], like


@pytest.mark.parametrize("count, words, edits", [(900, 300, (3, 7)), (2200, 120, (1, 4))])
def test_clouds_against_all_pairs(spark, count, words, edits):
    """One text with a few words replaced, many times: copies that should go do go, and no true pair is left."""
    r = random.Random(count)
    base = prose(words, r)
    texts = [edited(base, r.randint(*edits), r) for _ in range(count)]
    want, like = groups_of(texts)
    got = {x.id: x.leader for x in near_copies.near_copy_groups(docs(spark, [(i, t, "s") for i, t in enumerate(texts)])).collect()}
    found = [got.get(i, i) for i in range(count)]
    copies = [i for i in range(count) if want[i] != i]
    removed = [i for i in copies if found[i] != i]
    apart = sum(found[i] != found[j] for i, j in zip(*np.nonzero(np.tril(like, -1))))
    assert len(copies) > 300 and len(removed) >= 0.97 * len(copies)
    assert apart <= 0.03 * like.sum() / 2
    assert all(want[i] == want[f] for i, f in enumerate(found))  # nothing that is no copy went


def test_other_texts_under_one_id_survive(spark):
    a, b, c = (prose(80, random.Random(i)) for i in (1, 2, 3))
    rows = [(1, a, "s"), (1, b, "s"), (1, a, "s"), (2, edited(a, 1, random.Random(9)), "s"), (3, b.upper(), "s"), (4, c, "s"), (4, c, "t"), (5, None, "s"), (5, "", "s"), (6, " ", "s"), (None, a, "s")]
    kept = sorted((r.doc_id or 0, r.text or "") for r in near_copies.drop_copies(docs(spark, rows)).collect())
    assert kept == sorted([(0, a), (1, a), (1, b), (4, c), (5, "")])
    again = near_copies.drop_copies(docs(spark, rows).withColumnRenamed("lang", "leader").withColumnRenamed("shard", "content"))
    assert again.count() == 5 and {"leader", "content"} <= set(again.columns)
    groups = {(r.id, r.leader) for r in near_copies.near_copy_groups(docs(spark, rows)).collect()}
    assert groups == {(1, 1), (2, 1), (3, 1), (5, 5), (6, 5)}
