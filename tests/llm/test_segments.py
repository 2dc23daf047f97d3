"""Segment tables: crowded cells, larger radii, rows that clash in names, against all pairs."""

import random

import pytest

from blocktrail.llm import simhash
from blocktrail.llm.components import components
from tests.llm.test_native import docs
from tests.llm.test_text import brute_components


def signed(p):
    return p - (1 << 64) if p >> 63 else p


@pytest.mark.parametrize("hot", [0, 3, 64])
@pytest.mark.parametrize("radius", [2, 4])
def test_links_whatever_counts_as_crowded(spark, monkeypatch, hot, radius):
    """Clouds that agree in one half, chains across halves: the components are those of all pairs."""
    monkeypatch.setattr(simhash, "HOT", hot)
    r = random.Random(radius)
    prints = set()
    for _ in range(4):
        base = r.getrandbits(64)
        for _ in range(60):  # one half shared by all, the other near
            low = base
            for _ in range(r.randrange(0, 5)):
                low ^= 1 << r.randrange(32)
            prints |= {low, low ^ 1 << 32 + r.randrange(32)}
    for _ in range(30):
        prints.add(r.getrandbits(64))
    prints = sorted(prints)
    found = {x.node: x.root for x in components(simhash.links(spark.createDataFrame([(signed(p),) for p in prints], "fp bigint"), radius)).collect()}
    parent = {p: p for p in prints}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i, a in enumerate(prints):
        for b in prints[:i]:
            if (a ^ b).bit_count() <= radius:
                parent[max(root(a), root(b))] = min(root(a), root(b))
    groups, brute = {}, {}
    for p in prints:
        groups.setdefault(found.get(signed(p), signed(p)), set()).add(p)
        brute.setdefault(root(p), set()).add(p)
    assert sorted(map(sorted, groups.values())) == sorted(map(sorted, brute.values()))
    pairs = {(x.u, x.v) for x in simhash.links(spark.createDataFrame([(signed(p),) for p in prints], "fp bigint"), radius).collect()}
    assert all(((u ^ v) & (1 << 64) - 1).bit_count() <= radius for u, v in pairs)


def test_many_rows_of_one_fingerprint(spark):
    rows = [(i, "the same few words again and again", "s") for i in range(500)] + [(1000 + i, f"other words {i} " * 30, "s") for i in range(20)]
    got = {r.id: r.component for r in simhash.simhash_components(docs(spark, rows).withColumnsRenamed({"lang": "fp", "shard": "component"})).collect()}
    assert len(got) == 520 and all(got[i] == 0 for i in range(500))
    want = brute_components([(r.id, r.fp & (1 << 64) - 1) for r in simhash.fingerprints(docs(spark, rows)).collect()])
    assert got == want
