"""Access path choice from manifest statistics, and lookups over a block table."""

from __future__ import annotations

from collections.abc import Callable, Mapping
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from blocktrail.functions.keys import check_indexable, encode_column
from blocktrail.operators.chunk import Zoning
from blocktrail.operators.scan import PUSHED_KEYS, fetch_few, frontier_scan, needle_walk
from blocktrail.plans.build import Index
from blocktrail.plans.predicates import In, Predicate, answered, combined, indexed_leaves, leaves, probe_rows, probes_of, values_of

#: Expected share of blocks over which an index is refused.
REFUSE_AT = 0.5
#: Over which a column is not used even where there is no partition to read instead.
NEVER_AT = 0.9


#: Called with (table, columns asked for, access plan, candidate blocks if few) on every lookup; see measures.recorded.
LISTENERS: list[Callable[[str, list[str], AccessPlan, list[int] | None], None]] = []


@dataclass(frozen=True)
class AccessPlan:
    path: str
    columns: tuple[str, ...]
    expected_share: float
    reason: str


@dataclass(frozen=True)
class BlockTable:
    """Rows in numbered blocks (_seq), the types of the indexed columns, and the index with what it covers.

    logged is (zone, seq) of every committed block; indexed_to is the index's own version (the leaf level's mark), head
    the newest block.
    """

    name: str
    blocks: DataFrame
    kinds: Mapping[str, T.DataType]
    index: Index | None = None
    logged: DataFrame | None = None
    indexed_to: int | None = None
    head: int | None = None
    keys: Mapping[str, Column] = field(default_factory=dict)
    #: With several log parts, the index's version per part; block numbers are local * parts + part.
    offsets: Mapping[int, int] | None = None
    parts: int = 1
    #: Where block numbers are a dense arrival column divided by a number of rows: both, for the scan to prune by.
    arrival: tuple[str, int] | None = None
    zoning: Zoning | None = None
    #: Rows of the files that hold a few blocks, where a log knows them.
    opener: Callable[[list[int]], DataFrame] | None = None

    @property
    def spark(self) -> SparkSession:
        return self.blocks.sparkSession

    def key_columns(self) -> dict[str, Column]:
        return {c: self.keys[c] if c in self.keys else encode_column(F.col(c), kind) for c, kind in self.kinds.items()}

    def all_blocks(self) -> DataFrame:
        return self.logged.select("seq").distinct() if self.logged is not None else self.blocks.select(F.col("_seq").alias("seq")).distinct()

    def covered(self) -> bool:
        """Is every committed block indexed, by what is known without a look at the log?"""
        if self.head is None:
            return False
        if self.parts > 1:
            return False
        return self.indexed_to is not None and self.indexed_to >= self.head

    def tail(self) -> DataFrame:
        """Committed blocks that the index does not cover yet: (seq)."""
        return self.all_blocks().where(self._unindexed())

    def _unindexed(self) -> Column:
        if self.parts > 1:
            out = F.lit(True)
            for p in range(self.parts):
                out = F.when(F.pmod(F.col("seq"), F.lit(self.parts)) == p, F.col("seq") > (self.offsets or {}).get(p, -1)).otherwise(out)
            return out
        return F.col("seq") > F.lit(-1 if self.indexed_to is None else self.indexed_to)

    def _is_unindexed(self, seq: int) -> bool:
        return seq > ((self.offsets or {}).get(seq % self.parts, -1) if self.parts > 1 else (-1 if self.indexed_to is None else self.indexed_to))

    def zones_of(self, predicate: Predicate) -> list[int] | None:
        """The zones that can hold rows of the predicate: those of the key values it asks for, or None for all."""
        if self.zoning is None or not self.zoning.key or self.zoning.key not in self.blocks.columns:
            return None
        return self.zoning.route(values_of(predicate, self.zoning.key), self.blocks.schema[self.zoning.key].dataType)

    def few_candidates(self, predicate: Predicate, consistency: str = "committed", version: int | None = None, columns: tuple[str, ...] | None = None, stop_level: int | None = None, orphan_rule: str = "visit") -> list[int] | None:
        """Numbers of candidate blocks by a walk from the driver, at most PUSHED_KEYS; None where there is no index for the
        predicate or there are more."""
        self._check(consistency, version)
        kinds = {c: k for c, k in self.kinds.items() if columns is None or c in columns}
        found = indexed_leaves(predicate, kinds) if self.index is not None else []
        if not found or answered(predicate, found) is None:
            return None
        walk = needle_walk(self.index, probe_rows(found, kinds), version if consistency == "snapshot" else None, stop_level, orphan_rule, self.zones_of(predicate))
        if walk is None:
            return None
        named: dict[int, set[int]] = {}
        for i, _, _, seq in walk.found:
            named.setdefault(i, set()).add(seq)
        out = combined(predicate, found, named) or set()
        if consistency == "snapshot" and version is None:
            out = {s for s in out if not self._is_unindexed(s)}
        if len(out) > PUSHED_KEYS:
            return None
        if consistency == "committed" and not self.covered():
            late = [r.seq for r in self.tail().limit(PUSHED_KEYS + 1).collect()]
            if len(late) > PUSHED_KEYS:
                return None
            out |= set(late)
        return sorted(out) if len(out) <= PUSHED_KEYS else None

    def _check(self, consistency: str, version: int | None) -> None:
        if consistency not in ("committed", "snapshot"):
            raise ValueError(f"unknown consistency {consistency}")
        if version is not None and consistency == "committed":
            raise ValueError("a version is read as a snapshot")
        if version is not None and self.indexed_to is not None and version > self.indexed_to:
            raise ValueError(f"version {version} is past the index, which stands at {self.indexed_to}")

    def candidates(self, predicate: Predicate, consistency: str = "committed", version: int | None = None, columns: tuple[str, ...] | None = None, stop_level: int | None = None, orphan_rule: str = "visit") -> DataFrame:
        """Distinct (seq) of blocks that may hold rows of the predicate, out of the blocks that the read may see.

        All probes of a predicate go in one scan; per block the numbers of the probes that named it decide the boolean
        combination. The log's tail is added for each column before combining, as every column is unindexed there.
        """
        self._check(consistency, version)
        kinds = {c: k for c, k in self.kinds.items() if columns is None or c in columns}
        found = indexed_leaves(predicate, kinds) if self.index is not None else []
        condition = answered(predicate, found) if found else None
        if condition is None:
            visible = self.all_blocks()
            limit = version if version is not None else self.indexed_to
            if consistency == "snapshot" and limit is not None:
                visible = visible.where(F.col("seq") <= limit) if version is not None else visible.where(~self._unindexed())
            return visible
        few = self.few_candidates(predicate, consistency, version, columns, stop_level, orphan_rule)
        if few is not None:
            return self.spark.createDataFrame([(s,) for s in few], "seq bigint")
        rows = probe_rows(found, kinds)
        keys = sorted({k for _, _, k in rows}) if len(rows) <= PUSHED_KEYS else None
        rule = orphan_rule if orphan_rule != "bloom" else "visit"
        hits = frontier_scan(self.index, probes_of(self.spark, found, kinds), version if consistency == "snapshot" else None, stop_level, orphan_rule=rule, zones=self.zones_of(predicate), columns=sorted({x.name for x in found}), keys=keys)
        # a block has at most one number per probe of the predicate
        named = hits.groupBy("seq").agg(F.collect_set("probe_id").alias("ids")).where(condition).select("seq")
        if consistency == "committed":
            named = named.unionByName(self.tail()).distinct()
        elif version is None:
            named = named.where(~self._unindexed())
        return named

    def fetch(self, seqs: DataFrame | list[int], condition: Column) -> DataFrame:
        """Rows of candidate blocks that satisfy a condition. A few numbers go to the files that hold them, where the
        table knows them, and into the scan."""
        if isinstance(seqs, DataFrame):
            few = [r.seq for r in seqs.select("seq").distinct().limit(PUSHED_KEYS + 1).collect()]
            if len(few) > PUSHED_KEYS:
                return self.blocks.where(condition).join(seqs.select(F.col("seq").alias("_seq")).distinct(), "_seq", "left_semi")
            seqs = few
        return fetch_few(self.opener(seqs) if self.opener is not None and seqs else self.blocks, seqs, condition, arrival=self.arrival)

    def lookup(self, predicate: Predicate, consistency: str = "committed", version: int | None = None, path: str = "auto", partition: Predicate | None = None, orphan_rule: str = "visit") -> DataFrame:
        """The visible rows that satisfy the predicate: the same multiset by every path."""
        whole = predicate if partition is None else predicate & partition
        plan = choose_path(self, predicate, partition) if path == "auto" else AccessPlan(path, tuple(self.kinds), 1.0, "asked for")
        asked = sorted({x.name for x in leaves(whole)})
        if plan.path in ("scan", "partition"):
            for tell in LISTENERS:
                tell(self.name, asked, plan, None)
            if consistency == "committed":
                return self.blocks.where(whole.column()) if self.logged is None else self.fetch(self.all_blocks(), whole.column())
            return self.fetch(self.candidates(predicate, consistency, version, columns=()), whole.column())
        few = self.few_candidates(predicate, consistency, version, plan.columns, orphan_rule=orphan_rule)
        for tell in LISTENERS:
            tell(self.name, asked, plan, few)
        return self.fetch(self.candidates(predicate, consistency, version, plan.columns, orphan_rule=orphan_rule) if few is None else few, whole.column())


def choose_path(table: BlockTable, predicate: Predicate, partition: Predicate | None = None, distinct: Mapping[str, int] | None = None) -> AccessPlan:
    """Index or scan, by the expected share of blocks. A column of d keys whose leaves hold p pointers over b blocks
    names p / d of them per key; columns that name most blocks are left out of a conjunction, as they never narrow it.
    All three come from sketches kept beside the index: no level of it is read."""
    if table.index is None:
        return AccessPlan("partition" if partition else "scan", (), 1.0, "no index")
    found = indexed_leaves(predicate, table.kinds)
    if not found or answered(predicate, found) is None:
        return AccessPlan("partition" if partition else "scan", (), 1.0, "no indexed predicate narrows it")
    stats = table.index.stats()
    share = {}
    for leaf in found:
        s = stats.get(leaf.name)
        keys = len(leaf.values) if isinstance(leaf, In) else 1
        each = s.pointers / max(1, (distinct or {}).get(leaf.name, s.keys)) / max(1, s.blocks) if s else 0.0
        share[leaf.name] = min(1.0, max(share.get(leaf.name, 0.0), keys * each))
    useful = tuple(sorted(c for c, s in share.items() if s <= REFUSE_AT))
    narrowed = [x for x in found if x.name in useful]
    if not narrowed or answered(predicate, narrowed) is None:
        best = min(share.values())
        wide = [x for x in found if share[x.name] < NEVER_AT]
        if partition is None and wide and answered(predicate, wide) is not None:
            return AccessPlan("index", tuple(sorted({x.name for x in wide})), best, "wide, but fewer blocks than a scan")
        return AccessPlan("partition" if partition else "scan", (), best, f"the index would select {best:.0%} of the blocks")
    return AccessPlan("index+partition" if partition else "index", useful, min(share[c] for c in useful), f"{', '.join(useful)} select {min(share[c] for c in useful):.1%} of the blocks")


def make_table(name: str, blocks: DataFrame, columns: list[str]) -> BlockTable:
    kinds = {c: blocks.schema[c].dataType for c in columns}
    for c, kind in kinds.items():
        check_indexable(c, kind)
    return BlockTable(name, blocks, kinds)
