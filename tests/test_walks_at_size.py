"""Walks of many probes: what they find and visit, and that rows made on the way do not multiply probes by nodes."""

import pytest
from pyspark.sql import functions as F

from blocktrail.functions.bloom import node_blooms, positions_of
from blocktrail.functions.hashing import hash_text
from blocktrail.operators.scan import frontier_scan, nodes_accessed
from blocktrail.plans.build import build_index, compact, grow_ladder

BLOCKS, USERS = 70, 2000


@pytest.fixture(scope="module")
def forest(spark):
    """A forest in two steps, so that orphans are left at every level, whose small hash ranges are full."""
    rows = spark.range(BLOCKS * 100).select(F.expr("id div 100").alias("_seq"), F.expr(f"cast(pmod(hash(id), {USERS}) as string)").alias("user"))
    keys = {"user": F.col("user")}
    index = compact(build_index(rows.where("_seq < 45"), keys, grow_ladder(4, 2, (8, 2))), rows.where("_seq >= 45"), keys)
    probes = rows.select("user").distinct().select(F.xxhash64("user").alias("probe_id"), F.lit("user").alias("column"), F.col("user").alias("key"))
    return rows, index, probes


def most_rows(df) -> int:
    """The most rows that a step of the plan made."""
    most, todo = 0, [df._jdf.queryExecution().executedPlan()]
    while todo:
        node = todo.pop()
        name = node.nodeName()
        if name == "AdaptiveSparkPlan":
            todo.append(node.executedPlan())
        elif name.endswith("QueryStage"):
            todo.append(node.plan())
        made = node.metrics().get("numOutputRows")
        if made.isDefined():
            most = max(most, made.get().value())
        todo += [node.children().apply(i) for i in range(node.children().size())]
    return most


def test_scan_finds_all_and_makes_few_rows(spark, forest):
    rows, index, probes = forest
    found = frontier_scan(index, probes)
    got = {(r.key, r.seq) for r in found.collect()}
    assert got == {(r.user, r["_seq"]) for r in rows.select("user", "_seq").distinct().collect()}
    assert most_rows(found) <= BLOCKS * 100  # every probe comes to every leaf: 2000 times 18


def visited(index, nodes, held, blooms, key: str, rule: str) -> int:
    """Nodes one key comes to, node by node."""
    moduli = list(index.ladder.hashing.moduli)
    if rule == "leaves":
        return sum(n.level == 0 for n in nodes.values())
    seen, todo = set(), [n for n in nodes.values() if not n.parents]
    while todo:
        n = todo.pop()
        at = hash_text(key, n.level, moduli, index.ladder.hashing.family)
        if rule == "bloom" and not all(blooms.get((n.node_id, p // 64), 0) >> (p % 64) & 1 for p in positions_of(at)):
            continue
        if rule == "cost" and n.level and 1 + min(1.0, n.n_keys / moduli[n.level - 1]) * len(n.children) >= len(n.leaf_ids):
            seen |= set(n.leaf_ids)
            continue
        seen.add(n.node_id)
        todo += [nodes[c] for c in held.get((n.node_id, at), ())]
    return len(seen)


@pytest.mark.parametrize("rule", ["frontier", "leaves", "bloom", "cost"])
def test_visits_counted_and_few_rows_made(spark, forest, rule):
    _, index, probes = forest
    blooms = node_blooms(index.entries).cache()
    words = {(r.node_id, r.word): r.bits for r in blooms.collect()}
    nodes = {r.node_id: r for r in index.nodes.collect()}
    held = {(r.node_id, r.key): r.children for r in index.entries.where("level > 0").collect()}
    counted = nodes_accessed(index, probes, rule, blooms).groupBy("key").agg(F.sum("accessed").alias("n"))
    got = {r.key: r.n for r in counted.collect()}
    # every probe comes to every leaf: 2000 times 18, or four times that for Bloom positions of theirs; Bloom words of all
    # nodes have 64 bits each
    assert most_rows(counted) <= (64 * len(words) if rule == "bloom" else 5 * USERS)
    for key in sorted(got)[::40]:
        assert got[key] == visited(index, nodes, held, words, key, rule)
