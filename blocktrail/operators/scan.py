"""The frontier scan: probe parentless nodes level by level, follow hits down, end in block numbers.

Few probes (literals of a query) are walked from the driver: every level is one small scan with the hashed keys pushed
into the reader, and what it finds is bounded by MOST_HITS or handed to the other form. Probes that come as a DataFrame
are walked as one plan in which every level is read once.
"""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from blocktrail.functions.bloom import HASHES, WORDS, positions, positions_of
from blocktrail.functions.hashing import hash_text
from blocktrail.operators.prefix import running
from blocktrail.plans.build import Index

#: Probe keys and block numbers up to which they go into a scan as literals.
PUSHED_KEYS = 1000
#: Entries of one level, and orphans of one column, that the driver takes for a walk of few probes.
MOST_HITS, MOST_ORPHANS = 100_000, 200_000
#: Nodes of a level up to which their Bloom bits (512 bytes each) are sent to every task.
MOST_SENT = 1 << 16
RULES = ("visit", "cost", "bloom")


def _lkey(index: Index, level: int, key: str) -> str:
    moduli = index.ladder.hashing.moduli
    return hash_text(key, level, list(moduli) if moduli else None, index.ladder.hashing.family)


def _span(index: Index, level: int) -> int | None:
    moduli = index.ladder.hashing.moduli
    return moduli[min(level, len(moduli)) - 1] if moduli and level else None


def probe_level(index: Index, level: int, keys: dict[str, Iterable[str]], zones: Iterable[int] | None = None) -> DataFrame:
    """Entries of a level under the (already hashed) keys of each column. The keys of all columns together are a filter of
    their own, which the Parquet reader takes; which key belongs to which column is checked above it."""
    every = sorted({k for ks in keys.values() for k in ks})
    out = index.at_level(level, sorted(keys), zones).where(F.col("key").isin(*every))
    return out.where(reduce(Column.__or__, ((F.col("column") == c) & F.col("key").isin(*ks) for c, ks in keys.items()))) if len(keys) > 1 else out


@dataclass(frozen=True)
class Orphan:
    node_id: str
    column: str
    zone: int
    level: int
    seq_lo: int
    keys: int
    children: int
    leaves: int


def orphans_of(index: Index, columns: Iterable[str]) -> list[Orphan] | None:
    """The parentless nodes of some columns, kept with the forest (a generation never changes); None if they are too many
    for the driver."""
    known = index._held.setdefault("orphans", {})
    missing = sorted(set(columns) - set(known))
    if missing:
        rows = index.orphans().where(F.col("column").isin(*missing)).select("node_id", "column", "zone", "level", "seq_lo", "n_keys", F.size("children").alias("n"), F.size("leaf_ids").alias("m")).limit(MOST_ORPHANS + 1).collect()
        if len(rows) > MOST_ORPHANS:
            return None
        for c in missing:
            known[c] = []
        for r in rows:
            known[r["column"]].append(Orphan(r.node_id, r["column"], r.zone, r.level, r.seq_lo, r.n_keys, r.n, r.m))
    return [o for c in set(columns) for o in known[c]]


@dataclass
class Walk:
    """What few probes found: (probe_id, column, key, seq), and the (probe, node) visits per level."""

    found: set[tuple[int, str, str, int]] = field(default_factory=set)
    visited: dict[int, int] = field(default_factory=dict)


def _worth(index: Index, o: Orphan) -> bool:
    """Cost rule: an orphan above the leaves is opened if its own read and, on the chance of a hit, those of its children
    come to less than its leaves'."""
    span = _span(index, o.level)
    chance = min(1.0, o.keys / span) if span else 0.5
    return 1 + chance * o.children < o.leaves


def _excluded(index: Index, level: int, asked: dict[tuple[str, str], set[int]]) -> dict[tuple[str, str], set[str]]:
    """(column, hashed key) -> nodes of the level whose Bloom words exclude it."""
    if index.blooms_path is None:
        raise ValueError("the Bloom rule needs a forest with_blooms")
    bits = {(c, k): [(p // 64, p % 64) for p in dict.fromkeys(positions_of(k))] for c, k in asked}
    words = sorted({w for ps in bits.values() for w, _ in ps})
    rows = index.spark.read.parquet(index.blooms_path).where((F.col("level") == level) & F.col("column").isin(*{c for c, _ in asked}) & F.col("word").isin(*words)).select("column", "node_id", "word", "bits").collect()
    held: dict[tuple[str, str], dict[int, int]] = {}
    for r in rows:
        held.setdefault((r["column"], r.node_id), {})[r.word] = r.bits
    out: dict[tuple[str, str], set[str]] = {}
    for (c, k), ps in bits.items():
        out[c, k] = {n for (column, n), mine in held.items() if column == c and not all(mine.get(w, 0) >> b & 1 for w, b in ps)}
    return out


def needle_walk(index: Index, rows: list[tuple[int, str, str]], version: int | None = None, stop_level: int | None = None, orphan_rule: str = "visit", zones: list[int] | None = None) -> Walk | None:
    """The walk of few probes (probe_id, column, key), a scan per level; None where it would grow past its bounds.

    stop_level sends orphans at or above it straight to their leaves. orphan_rule says which orphans are opened: all
    ("visit"), those whose expected cost is under their leaves' ("cost", the others' leaves are read), or those whose
    Bloom words may hold the key ("bloom"). None of them changes what is found.
    """
    if orphan_rule not in RULES:
        raise ValueError(f"unknown orphan rule {orphan_rule}")
    walk = Walk()
    if not rows:
        return walk
    columns = {c for _, c, _ in rows}
    free = orphans_of(index, columns)
    if free is None or len(rows) > PUSHED_KEYS:
        return None
    if zones is not None:
        free = [o for o in free if o.zone in zones]
    if version is not None:
        free = [o for o in free if o.seq_lo <= version]
    jumped: set[str] = set()
    reached: dict[str, set[int]] = {}  # node -> rows of `rows` that lead there
    for level in range(index.levels, -1, -1):
        here = [o for o in free if o.level == level]
        over = {o.node_id for o in here if level and ((stop_level is not None and level >= max(1, stop_level)) or (orphan_rule == "cost" and not _worth(index, o)))}
        jumped |= over
        opened = {o.node_id: o.column for o in here if o.node_id not in over}
        asked: dict[tuple[str, str], set[int]] = {}
        for i, (_, c, k) in enumerate(rows):
            asked.setdefault((c, _lkey(index, level, k)), set()).add(i)
        skipped = _excluded(index, level, asked) if orphan_rule == "bloom" and opened else {}
        leaves = _leaves_of(index, jumped, columns) if level == 0 and jumped else {}
        per_column: dict[str, int] = {}
        for c in opened.values():
            per_column[c] = per_column.get(c, 0) + 1
        walk.visited[level] = sum(len(s) for s in reached.values()) + sum(len(own) * (per_column.get(c, 0) - len(skipped.get((c, k), set()) & opened.keys())) for (c, k), own in asked.items()) + sum(len([1 for _, c, _ in rows if c == column]) for column in leaves.values())
        below: dict[str, set[int]] = {}
        if opened or reached or leaves:
            keys: dict[str, list[str]] = {}
            for c, k in asked:
                keys.setdefault(c, []).append(k)
            pointer = "ptrs" if level == 0 else "children"
            hits = probe_level(index, level, keys, zones).select("column", "node_id", "key", pointer).limit(MOST_HITS + 1).collect()
            if len(hits) > MOST_HITS:
                return None
            down = _children_of(index, level, {r.node_id for r in hits}) if level and index.ladder.mode == "set" else {}
            for column, node, key, pointers in hits:
                own = asked[column, key]
                if not (node in leaves or (node in opened and node not in skipped.get((column, key), ()))):
                    own = own & reached.get(node, set())
                if not own:
                    continue
                if level == 0:
                    walk.found |= {(rows[i][0], column, rows[i][2], s) for s in pointers if version is None or s <= version for i in own}
                else:
                    for child in down.get(node, pointers):
                        below.setdefault(child, set()).update(own)
        reached = below
    return walk


def _children_of(index: Index, level: int, nodes: set[str]) -> dict[str, list[str]]:
    """Set mode keeps children on the node rows; nodes are what a walk has hit."""
    rows = index.node_rows.where((F.col("level") == level) & F.col("node_id").isin(*nodes)).select("node_id", "children").collect() if nodes else []
    return {r.node_id: r.children for r in rows}


def _leaves_of(index: Index, orphans: set[str], columns: Iterable[str]) -> dict[str, str]:
    rows = index.orphans().where(F.col("column").isin(*columns) & F.col("node_id").isin(*orphans)).select("column", F.explode("leaf_ids").alias("leaf")).collect()  # leaves of orphans the driver holds
    return {r.leaf: r["column"] for r in rows}


def frontier_scan(index: Index, probes: DataFrame, version: int | None = None, stop_level: int | None = None, from_level: int = 0, orphan_rule: str = "visit", zones: list[int] | None = None, columns: Iterable[str] | None = None, keys: Iterable[str] | None = None) -> DataFrame:
    """Distinct (probe_id, column, key, seq) of candidate blocks for probes(probe_id, column, key).

    Levels run from the top down to 0: leaves can be orphans too, and ending above them would lose their blocks. A level
    is read once: its entries meet the probes by (column, hashed key), and stay where the node is an orphan or was hit
    from above; hits carry their children along. Above the leaves a walk is one per hashed key, as probes of one hashed key
    walk alike: what a level hits is bounded by its pointers, however many probes there are. With a version, nodes that begin after it are skipped and pointers past
    it are cut: nodes that reach over the version still give what lies before it. stop_level ends the descent there:
    orphans at or above it go straight to their leaves, as do those that the cost rule refuses; one that sends every orphan
    there leaves the leaf level alone to read. from_level exists to show what a walk that leaves out lower orphans loses.
    columns, zones and (few) keys, where the caller knows them, go to the reader.
    """
    if orphan_rule not in ("visit", "cost"):
        raise ValueError("probes of a DataFrame are walked by the rules visit or cost")
    if stop_level is not None and stop_level <= 1 and from_level == 0:
        return _leaf_hits(index, probes, version, zones, columns, keys)
    free_ids = index.orphans().select("node_id", "column", "level", "zone", "seq_lo", "n_keys", F.size("children").alias("n"), "leaf_ids")
    if columns is not None:
        free_ids = free_ids.where(F.col("column").isin(*columns))
    if zones is not None:
        free_ids = free_ids.where(F.col("zone").isin(*zones))
    if version is not None:
        free_ids = free_ids.where(F.col("seq_lo") <= version)
    hashing = index.ladder.hashing
    hits = leaves = None
    for level in range(index.levels, -1, -1):
        asked = probes.select("probe_id", "column", "key", F.col("key").alias("lkey")) if level == 0 else probes.select("column", hashing.key_at(F.col("key"), level).alias("lkey")).distinct()
        here = index.at_level(level, columns, zones)
        if keys is not None:
            here = here.where(F.col("key").isin(*{_lkey(index, level, k) for k in keys}))
        free = free_ids.where(F.col("level") == level)
        skip = None
        if stop_level is not None and level >= max(stop_level, 1):
            skip, free = free, free.limit(0)
        elif orphan_rule == "cost" and level:
            span = _span(index, level)
            chance = F.least(F.lit(1.0), F.col("n_keys") / F.lit(float(span))) if span else F.lit(0.5)
            worth = 1 + chance * F.col("n") < F.size("leaf_ids")
            skip, free = free.where(~worth), free.where(worth)
        if skip is not None:
            jumped = skip.select(F.explode("leaf_ids").alias("node_id"))
            leaves = jumped if leaves is None else leaves.unionByName(jumped)
        opened = free.select("node_id")
        if level == 0 and leaves is not None:
            opened = opened.unionByName(leaves).distinct()
        if level < from_level:
            opened = opened.limit(0)
        pointer = "ptrs" if level == 0 else "children"
        met = here.select("column", "node_id", F.col("key").alias("lkey"), pointer).join(asked, ["column", "lkey"])
        met = met.join(opened.withColumn("free", F.lit(True)), "node_id", "left")
        if hits is None:
            met = met.where("free")
        else:
            met = met.withColumn("above", hashing.next_key(F.col("lkey"), level + 1)).join(hits.withColumn("hit", F.lit(True)), ["node_id", "column", "above"], "left").where("free or hit")
        if level == 0:
            out = met.select("probe_id", "column", "key", F.explode("ptrs").alias("seq")).distinct()
            return out if version is None else out.where(F.col("seq") <= version)
        if index.ladder.mode == "set":
            met = met.drop("children").join(index.node_rows.select("node_id", "children"), "node_id")
        hits = met.select("column", F.col("lkey").alias("above"), F.explode("children").alias("node_id")).distinct()
    raise AssertionError("unreachable")


def _leaf_hits(index: Index, probes: DataFrame, version: int | None, zones: list[int] | None, columns: Iterable[str] | None, keys: Iterable[str] | None) -> DataFrame:
    """The walk that opens every leaf: each is an orphan or lies under one, so the probes meet the leaf level as it is."""
    here = index.at_level(0, columns, zones)
    if keys is not None:
        here = here.where(F.col("key").isin(*keys))
    out = here.select("column", "key", "ptrs").join(probes.select("probe_id", "column", "key"), ["column", "key"])
    out = out.select("probe_id", "column", "key", F.explode("ptrs").alias("seq")).distinct()
    return out if version is None else out.where(F.col("seq") <= version)


def nodes_accessed(index: Index, probes: DataFrame, rule: str = "frontier", blooms: DataFrame | None = None) -> DataFrame:
    """(probe_id, column, key, level, accessed): candidate (probe, node) pairs before the key test, by level. They are counted
    per column for orphans and per hashed key for what lies under them, not made: a node has one parent at most.

    rule "frontier" visits every orphan; "leaves" skips all internal nodes and reads every leaf; "bloom" leaves out nodes
    whose Bloom words exclude the key, with everything beneath them; "cost" visits an orphan above the leaves only if the
    expected work (its own read plus, on the chance of a hit, that of its children) is less than its leaves'.
    """
    hashing = index.ladder.hashing
    asked = probes.select("probe_id", "column", "key").distinct()
    rows = index.node_rows.select("column", "level", "node_id", "seq_lo", "n_keys", "children", "leaf_ids")
    # (level, level of the hashed keys or None for all of a column, DataFrame of (column, at, n))
    parts: list[tuple[int, int | None, DataFrame]] = []
    if rule == "leaves":
        parts.append((0, None, rows.where("level = 0").groupBy("column").agg(F.count("*").alias("n"))))
    hits = None
    for level in range(index.levels, -1, -1) if rule != "leaves" else ():
        here = rows.where(F.col("level") == level)
        free = index.orphans().where(F.col("level") == level).select("column", "node_id", "n_keys", "children", "leaf_ids")
        own = hits.join(here.drop("level", "seq_lo"), ["column", "node_id"]) if hits is not None else None
        if rule == "cost" and level:
            span = _span(index, level)
            chance = F.least(F.lit(1.0), F.col("n_keys") / F.lit(float(span))) if span else F.lit(0.5)
            visit = 1 + chance * F.size("children") < F.size("leaf_ids")
            jumped = F.sum(F.size("leaf_ids")).alias("n")
            parts.append((0, None, free.where(~visit).groupBy("column").agg(jumped)))
            free = free.where(visit)
            if own is not None:
                parts.append((0, level + 1, own.where(~visit).groupBy("column", F.col("above").alias("at")).agg(jumped)))
                own = own.where(visit)
        if rule == "bloom":
            parts.append((level, level, _bloom_counts(index, level, here, free, own, asked, blooms)))
        else:
            parts.append((level, None, free.groupBy("column").agg(F.count("*").alias("n"))))
            if own is not None:
                parts.append((level, level + 1, own.groupBy("column", F.col("above").alias("at")).agg(F.count("*").alias("n"))))
        if level:
            wanted = asked.select("column", hashing.key_at(F.col("key"), level).alias("lkey")).distinct()
            held = index.entries.where(F.col("level") == level).select("column", "node_id", F.col("key").alias("lkey"), "children").join(wanted, ["column", "lkey"], "left_semi")
            met = held.join(free.select("node_id"), "node_id", "left_semi")
            if own is not None:
                met = met.unionByName(held.withColumn("above", hashing.next_key(F.col("lkey"), level + 1)).join(own.select("column", "above", "node_id"), ["column", "above", "node_id"], "left_semi").drop("above"))
            if index.ladder.mode == "set":
                met = met.drop("children").join(here.select("node_id", "children"), "node_id")
            hits = met.select("column", F.col("lkey").alias("above"), F.explode("children").alias("node_id")).distinct()
    out = None
    for level, of, counts in parts:
        met = asked.join(counts, "column") if of is None else asked.withColumn("at", hashing.key_at(F.col("key"), of)).join(counts, ["column", "at"])
        met = met.select("probe_id", "column", "key", F.lit(level).alias("level"), "n")
        out = met if out is None else out.unionByName(met)
    return out.groupBy("probe_id", "column", "key", "level").agg(F.sum("n").cast("bigint").alias("accessed"))


def _bloom_counts(index: Index, level: int, nodes: DataFrame, free: DataFrame, own: DataFrame | None, asked: DataFrame, blooms: DataFrame) -> DataFrame:
    """(column, at, n): how many of the nodes of a level that a hashed key comes to may hold it by their Bloom words.

    Nodes are taken by 64: bit i of matrix[p] tells whether node i of the 64 has Bloom bit p, so one AND of a key's
    positions with the nodes it comes to tests them all; pairs of key and node are never made.
    """
    hashing = index.ladder.hashing
    ranked = running(nodes.select("column", "node_id", "seq_lo"), ["column"], ["seq_lo", "node_id"], "seq_lo", {"rank": ("sum", F.lit(1).cast("bigint"))})
    slots = ranked.select("column", "node_id", F.expr("(rank - 1) div 64").alias("chunk"), F.expr("shiftleft(1L, cast((rank - 1) % 64 as int))").alias("slot"))
    bit = F.explode(F.sequence(F.lit(0), F.lit(63))).alias("bit")
    spread = blooms.join(slots, "node_id").repartition("column", "chunk").select("column", "chunk", "word", "bits", "slot", bit)
    held = spread.where(F.expr("shiftright(bits, bit) & 1 = 1")).select("column", "chunk", F.expr("word * 64 + bit").alias("place"), "slot")
    every = slots.select("column", "chunk", F.lit(0).cast("bigint").alias("slot")).distinct().repartition("column", "chunk").withColumn("place", F.explode(F.sequence(F.lit(0), F.lit(WORDS * 64 - 1))))
    places = held.unionByName(every).groupBy("column", "chunk", "place").agg(F.bit_or("slot").alias("bits"))
    matrix = places.groupBy("column", "chunk").agg(F.array_sort(F.collect_list(F.struct("place", "bits"))).alias("m")).select("column", "chunk", F.col("m.bits").alias("matrix"))
    if nodes.count() <= MOST_SENT:
        matrix = F.broadcast(matrix)
    keys = asked.where("key is not null").select("column", hashing.key_at(F.col("key"), level).alias("at"), hashing.key_at(F.col("key"), level + 1).alias("above")).distinct()
    keys = keys.select("*", *[positions(F.col("at"))[i].alias(f"p{i}") for i in range(HASHES)])
    names = ["column", "at", "chunk", "come", *[f"p{i}" for i in range(HASHES)]]
    # every key comes to the free nodes: no equality to deal by, or all would go to one task a column
    at_all = free.join(slots, ["column", "node_id"]).groupBy(F.col("column").alias("of"), "chunk").agg(F.bit_or("slot").alias("come"))
    come = keys.join(at_all, (F.col("of") <= F.col("column")) & (F.col("of") >= F.col("column"))).select(*names)
    if own is not None:
        come = come.unionByName(own.join(slots, ["column", "node_id"]).groupBy("column", "above", "chunk").agg(F.bit_or("slot").alias("come")).join(keys, ["column", "above"]).select(*names))
    tested = reduce(Column.bitwiseAND, [F.col("matrix")[F.col(f"p{i}").cast("int")] for i in range(HASHES)], F.col("come"))
    return come.join(matrix, ["column", "chunk"]).select("column", "at", F.bit_count(tested).alias("n")).where("n > 0").groupBy("column", "at").agg(F.sum("n").alias("n"))


def _runs(seqs: list[int], most: int = 64) -> list[tuple[int, int]]:
    """Sorted numbers as ranges; at most so many, the smallest gaps closed first."""
    runs = []
    for s in sorted(seqs):
        if runs and s == runs[-1][1] + 1:
            runs[-1][1] = s
        else:
            runs.append([s, s])
    if len(runs) > most:
        widest = sorted(sorted(range(1, len(runs)), key=lambda i: runs[i - 1][1] - runs[i][0])[: most - 1])
        starts = [0, *widest]
        runs = [[runs[a][0], runs[b - 1][1]] for a, b in zip(starts, [*starts[1:], len(runs)])]
    return [(a, b) for a, b in runs]


def fetch_blocks(blocks: DataFrame, seqs: DataFrame, predicate, seq: str = "_seq", arrival: tuple[str, int] | None = None) -> DataFrame:
    """Rows of the candidate blocks that satisfy the predicate, which always goes to the scan.

    Up to PUSHED_KEYS block numbers go by fetch_few. More come in by a semi join, broadcast by Spark only if small.
    """
    few = [r.seq for r in seqs.select("seq").distinct().limit(PUSHED_KEYS + 1).collect()]  # bounded
    if len(few) <= PUSHED_KEYS:
        return fetch_few(blocks, few, predicate, seq, arrival)
    return blocks.where(predicate).join(seqs.select(F.col("seq").alias(seq)).distinct(), seq, "left_semi")


def fetch_few(blocks: DataFrame, few: list[int], predicate, seq: str = "_seq", arrival: tuple[str, int] | None = None) -> DataFrame:
    """Rows of a few candidate blocks: their numbers are literals of the scan, where a stored block column skips files and
    row groups by them; where the number is derived from a dense arrival column (column, rows a block), ranges of that
    column do so."""
    out = blocks.where(F.col(seq).isin(*few) if few else F.lit(False))
    if few and arrival:
        column, rows = arrival
        out = out.where(reduce(Column.__or__, [F.col(column).between(a * rows, b * rows + rows - 1) for a, b in _runs(few)]))
    elif few:
        out = out.where(reduce(Column.__or__, [F.col(seq).between(a, b) for a, b in _runs(few)]))
    return out.where(predicate)
