"""Near copies inside large band buckets, against brute force."""

import random
from collections import defaultdict

import numpy as np

from blocktrail.llm import near_copies
from blocktrail.llm.simhash import hashes, shingles
from tests.llm.test_native import docs
from tests.llm.test_text import edited, prose


def test_copies_in_large_buckets(spark, monkeypatch):
    """Texts on one template below the threshold, with real copies among them that are no heads of their buckets."""
    r = random.Random(4)
    template = prose(200, r)
    texts = [edited(template, 4, r) for _ in range(400)]
    texts += [edited(t, 3, r) for t in texts[:60]]
    sets = [set(shingles(t.encode().split(), 5)) for t in texts]
    keys = [set(near_copies.bands(np.unique(hashes(sorted(s)).view(">u8").astype(np.uint64).ravel())).tolist()) for s in sets]
    linked = [(i, j) for i in range(len(sets)) for j in range(i) if keys[i] & keys[j] and len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j])]
    root = list(range(len(texts)))

    def top(i):
        while root[i] != i:
            i = root[i]
        return i

    for i, j in linked:
        a, b = sorted((top(i), top(j)))
        root[b] = a
    want = defaultdict(set)
    for i in range(len(texts)):
        want[top(i)].add(i)
    for part in (1024, 40):  # one part, and several that meet
        monkeypatch.setattr(near_copies, "PART", part, raising=False)
        got = {x.id: x.leader for x in near_copies.near_copy_groups(docs(spark, [(i, t, "s") for i, t in enumerate(texts)])).collect()}
        assert len(linked) > 40 and len(want) > 200
        assert all(got.get(i, i) == got.get(j, j) for i, j in linked)
        for i, leader in got.items():
            assert leader <= i
