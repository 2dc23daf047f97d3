"""Table functions for SQL users: which nodes a lookup visits, and candidate blocks of a key."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import udtf

from blocktrail.plans.build import Index
from blocktrail.functions.hashing import hash_text


def explain_lookup(index: Index, column: str, key: str) -> DataFrame:
    """(level, node_id, hit) of every node that the frontier walk opens for a key: for people, so small by nature."""
    spark = index.entries.sparkSession
    nodes = {r.node_id: r for r in index.nodes.where(index.nodes["column"] == column).collect()}
    moduli, family = index.ladder.hashing.moduli, index.ladder.hashing.family
    rows, follow = [], set()
    for level in range(index.levels, -1, -1):
        opened = sorted({n for n, r in nodes.items() if r.level == level and not r.parents} | {n for n in follow if nodes[n].level == level})
        hashed = hash_text(key, level, list(moduli) if moduli else None, family)
        here = index.entries.where((index.entries["column"] == column) & (index.entries["level"] == level) & (index.entries["key"] == hashed))
        hits = {r.node_id: r for r in here.where(here["node_id"].isin(opened)).collect()} if opened else {}
        rows += [(level, n, n in hits) for n in opened]
        follow = {c for n, r in hits.items() for c in (r.children if index.ladder.mode == "key" else nodes[n].children)}
    return spark.createDataFrame(rows, "level int, node_id string, hit boolean")


def register_index_probe(spark: SparkSession, index: Index, name: str = "index_probe", limit: int = 100_000) -> str:
    """SQL: SELECT * FROM index_probe('column', 'key') gives seq. The pairs travel in the function, so only indexes of at
    most `limit` leaf entries are taken; larger ones are probed by frontier_scan."""
    rows = index.entries.where("level = 0").select("column", "key", "ptrs").limit(limit + 1).collect()
    if len(rows) > limit:
        raise ValueError(f"the index has over {limit} leaf entries; use frontier_scan")
    held: dict[tuple[str, str], set[int]] = {}
    for r in rows:
        held.setdefault((r["column"], r["key"]), set()).update(r["ptrs"])

    class Probe:
        def eval(self, column: str, key: str):
            for seq in sorted(held.get((column, key), ())):
                yield (seq,)

    spark.udtf.register(name, udtf(Probe, returnType="seq bigint"))
    return name
