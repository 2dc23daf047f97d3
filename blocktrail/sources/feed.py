"""A stored feed: ingest with its log protocol, asynchronous hydration, compaction, lookups, upkeep."""

from __future__ import annotations

import time
import uuid
from dataclasses import dataclass, replace

from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from blocktrail.agent import retry
from blocktrail.operators.chunk import Zoning, coalesce_chunks, number_rows, range_bounds
from blocktrail.operators.prefix import running
from blocktrail.plans.access import BlockTable, make_table
from blocktrail.plans.build import Index, LadderSpec, build_index, check_marks, check_reachability, compact, consolidate, grow_ladder, index_from, level_marks, purge, with_blooms
from blocktrail.plans.predicates import Predicate
from blocktrail.scratch import Files
from blocktrail.sources.plog import CommitConflict, ProgressLog, past
from blocktrail.sources.store import BlockStore, dedup
from blocktrail.spec import FeedSpec
from blocktrail.tier import IndexCache, TierPolicy

#: Index segments over which hydration folds them into one.
MOST_SEGMENTS = 256
#: Tombstones up to which a scan gets them as literals; more come in by an anti join.
FEW = 1000
_EMPTY = {"segments": [], "open": None, "manifests": [], "waiting": None, "stats": None, "blooms": None, "offsets": {}, "gone": [], "replaced": [], "placed": [], "bounds": None, "purged": 0}


class InjectedFailure(RuntimeError):
    """Raised where a test asks for a failure."""


@dataclass(frozen=True)
class CompactionPolicy:
    """When the index takes in what it does not cover: after so many new blocks, or once the oldest of them has waited so
    long. max_tail is the most unindexed blocks that reads shall have to scan."""

    every_blocks: int = 64
    max_tail: int = 1024
    max_seconds: float | None = None

    def due(self, lag: int, waited: float = 0.0) -> bool:
        return lag >= min(self.every_blocks, self.max_tail) or bool(lag and self.max_seconds is not None and waited >= self.max_seconds)


class Feed:
    def __init__(self, spark: SparkSession, root: str, spec: FeedSpec, ladder: LadderSpec | None = None, log_mode: str = "after", log_backend: str = "files", policy: CompactionPolicy | None = None, cache_from: int | None = 1):
        self.spark, self.root, self.spec, self.ladder = spark, root.rstrip("/"), spec, ladder or grow_ladder()
        self.files = Files(spark, self.root)
        self.log = ProgressLog(spark, self.root, spec.log_parts, log_mode, log_backend)
        self.store = BlockStore(spark, self.root)
        self.policy = policy or CompactionPolicy()
        #: Index levels from cache_from up stay in memory, for all readers of this feed.
        self.cache = IndexCache(cache_from) if cache_from is not None else None
        self._known: dict = {}

    @classmethod
    def create(cls, spark: SparkSession, root: str, spec: FeedSpec, **options) -> Feed:
        feed = cls(spark, root, spec, **options)
        if not feed.files.create("catalog.json", spec.to_json()):
            raise ValueError(f"{root} holds a feed already")
        return feed

    @classmethod
    def open(cls, spark: SparkSession, root: str, **options) -> Feed:
        return cls(spark, root, FeedSpec.from_json(Files(spark, root).read("catalog.json")), **options)

    # --- ingest

    def _chunked(self, df: DataFrame, order: list[str], path: str | None = None) -> tuple[DataFrame, int]:
        """Rows with _chunk 0.. in arrival order and _row, and the number of chunks."""
        numbered = number_rows(df, order, "_row", path)
        if self.spec.chunk_rows:
            cut = numbered.withColumn("_chunk", F.expr(f"_row div {self.spec.chunk_rows}"))
        else:
            seconds = self.spec.chunk_seconds or 60
            # a row without a time goes with the earliest stretch
            stretch = F.coalesce(F.floor(F.unix_micros(F.col(self.spec.primary.name).cast("timestamp")) / (seconds * 1_000_000)), F.lit(0))
            cut = numbered.withColumn("_stretch", stretch)
            found = cut.select("_stretch", F.lit(0).alias("all_")).distinct()
            ranks = running(found, ["all_"], ["_stretch"], "_stretch", {"n_": ("sum", F.lit(1).cast("bigint"))}).select("_stretch", (F.col("n_") - 1).alias("_chunk"))
            cut = cut.join(ranks, "_stretch").drop("_stretch")
        top = cut.agg(F.max("_chunk")).first()[0]
        return cut, 0 if top is None else int(top) + 1

    def ingest(self, df: DataFrame, order: list[str], batch_id: str | None = None, part: int = 0, sync: bool = False, fail_at: str | None = None, retries: int = 3) -> str:
        """Data first, then one log entry per block in one atomic append, then the acknowledgement (the return).

        A batch id that is logged already is acknowledged again without new data. fail_at ("data", "log", "ack") injects
        a failure; after "log" the data stays on disk but no read sees it. sync also indexes before acknowledging. Rows
        are sorted and written once aside, then laid into the store as they come.
        """
        batch_id = batch_id or uuid.uuid4().hex[:12]
        if self.log.known(batch_id):
            return batch_id
        for c in [f.name for f in self.spec.fields if f.name not in df.columns]:
            df = df.withColumn(c, F.lit(None).cast(self.spec.schema[c].dataType))
        for f in self.spec.fields:
            if f.path:
                source, _, path = f.path.partition(":")
                df = df.withColumn(f.name, F.get_json_object(source, path).cast(f.data_type))
        extra = [c for c in order if c not in {f.name for f in self.spec.fields}]
        df = df.select(*[F.col(f.name).cast(f.data_type).alias(f.name) for f in self.spec.fields], *[F.col(c).alias(f"order_{c}") for c in extra])
        order = [f"order_{c}" if c in extra else c for c in order]
        aside = f"aside/{uuid.uuid4().hex}"
        cut, blocks = self._chunked(df, order, f"{self.root}/{aside}")
        cut = cut.select(*[f.name for f in self.spec.fields], "_row", "_chunk")
        if not blocks:
            self.files.delete(aside)
            return batch_id
        if self.log.mode == "intent_first":
            self.log.intend(batch_id, {"blocks": blocks})
        tries = 0

        def attempt() -> None:
            nonlocal tries
            tries += 1
            start = self.log.next_numbers(blocks, part)[0]
            if fail_at == "data":
                raise InjectedFailure("data append failed")
            rows = cut.withColumn("_seq", F.col("_chunk") * self.log.parts + F.lit(start)).drop("_chunk").withColumn("_log_part", F.lit(part))
            if self.spec.time_partition:
                rows = rows.withColumn("p_time", F.date_format(self.spec.primary.name, self.spec.time_partition.replace("/", "-")))
            handles = self.store.append(rows, batch_id, "p_time" if self.spec.time_partition else None, clock=self.spec.primary.name if self.spec.primary else None, laid=bool(self.spec.chunk_rows))
            if fail_at == "log":
                raise InjectedFailure("log append failed")
            self.log.claim(batch_id, part, start)
            try:
                self.log.commit(handles, batch_id, part, tries)
            except CommitConflict:
                self.store.drop(handles[0]["uri"])
                raise

        try:
            retry(attempt, retries, only=CommitConflict)
        finally:
            self.files.delete(aside)
        if sync:
            self.hydrate()
        if fail_at == "ack":
            raise InjectedFailure("acknowledgement lost")
        return batch_id

    # --- index generations

    def _generations(self) -> list[str]:
        return [n for n in self.files.names("index/_gen") if n.endswith(".json")]

    def _state(self, name: str | None = None) -> dict:
        """What a generation file says; the newest one unless named."""
        names = self._generations()
        name = name or (names[-1] if names else None)
        if name is None:
            return dict(_EMPTY) | {"number": -1}
        key = ("state", name)
        if key not in self._known:
            self._known[key] = _EMPTY | self.files.read_json(f"index/_gen/{name}") | {"number": int(name.split(".")[0])}
        return self._known[key]

    def index(self) -> Index | None:
        state = self._state()
        if not state["manifests"]:
            return None
        key = ("index", state["number"])
        if key not in self._known:
            self._known = {k: v for k, v in self._known.items() if k[0] != "index"}
            self._known[key] = index_from(self.spark, f"{self.root}/index", self.ladder, state, self.cache)
        return self._known[key]

    def offsets(self) -> dict[int, int]:
        return {int(p): s for p, s in self._state()["offsets"].items()}

    def _publish(self, after: dict, **changes) -> None:
        """Name a generation with one file created if absent: readers see the old or the new one, and of two publishers
        from the same one (`after`) one fails. Segments are shared between generations; only new ones were written."""
        told = {k: v for k, v in (after | changes).items() if k != "number"}
        if not self.files.create_json(f"index/_gen/{after['number'] + 1:06d}.json", told):
            raise CommitConflict(f"generation {after['number'] + 1} exists")

    def hydrate(self, upto: dict[int, int] | None = None) -> int:
        """Index the log's blocks past the stored offset, in whole prefixes per part; the number of blocks taken in.

        Only new blocks' data is read. Their leaves join open leaf orphans; everything covered stays as it is. Range
        zones get their bounds from the first blocks and keep them.
        """
        state = self._state()
        offsets, goal = self.offsets(), self.log.heads()
        if upto is not None:
            goal = {p: min(h, upto.get(p, h)) for p, h in goal.items()}
        window = lambda c: past(F.col(c), offsets, self.log.parts) & ~past(F.col(c), goal, self.log.parts)
        entries = self._placed(self.log.entries(), state).where(window("seq"))
        listed = entries.groupBy("uri").agg(F.count("*").alias("n")).collect()  # one row per new batch
        if not listed:
            return 0
        rows = self._read_blocks([r.uri for r in listed]).where(window("_seq"))
        table = make_table(self.spec.name, rows, [f.name for f in self.spec.indexed])
        if self.spec.zone[0] == "range" and self.spec.zone[2] > 1 and state["bounds"] is None:
            state = state | {"bounds": range_bounds(rows, self.spec.zone[1], self.spec.zone[2])}
        zoning = self._zoning(state)
        zone = zoning.column() if zoning else None
        old, keys = self.index(), table.key_columns()
        fresh = compact(old, rows, keys, zone=zone) if old is not None else build_index(rows, keys, self.ladder, zone=zone, root=f"{self.root}/index")
        if len(fresh.segments) > MOST_SEGMENTS:
            fresh = consolidate(fresh)
        self._publish(state, **fresh.describe(), offsets={str(p): s for p, s in goal.items()})
        return sum(r.n for r in listed)

    def maintain(self, policy: CompactionPolicy | None = None, waited: float = 0.0) -> int:
        """Hydrate if the policy says it is time; the number of blocks taken in."""
        return self.hydrate() if (policy or self.policy).due(sum(self.lag().values()), waited) else 0

    def add_blooms(self) -> None:
        """Keep Bloom words of all nodes beside the index, for lookups by the Bloom rule."""
        self._publish(self._state(), **with_blooms(self.index()).describe())

    def _zoning(self, state: dict | None = None) -> Zoning | None:
        policy, key, zones = self.spec.zone
        if zones <= 1:
            return None
        bounds = (state or self._state())["bounds"]
        return Zoning(policy, key, zones, tuple(bounds) if bounds is not None else None)

    # --- reading

    def _schema(self) -> T.StructType:
        extra = [T.StructField("_seq", T.LongType()), T.StructField("_row", T.LongType()), T.StructField("_log_part", T.IntegerType())]
        return T.StructType([*self.spec.schema.fields, *extra, *([T.StructField("p_time", T.StringType())] if self.spec.time_partition else [])])

    def _read_blocks(self, paths: list[str]) -> DataFrame:
        found = self.store.read(sorted(paths), self._schema())
        return self.spark.createDataFrame([], self._schema()) if found is None else found.select(*self._schema().names)

    def _placed(self, entries: DataFrame, state: dict) -> DataFrame:
        """Entries with the place of blocks that upkeep has rewritten since."""
        if not state["placed"]:
            return entries
        moved = self.spark.read.schema("seq bigint, to_uri string, to_file string, rewrite int").parquet(*state["placed"])
        moved = moved.groupBy("seq").agg(F.max_by(F.struct("to_uri", "to_file"), "rewrite").alias("to"))
        return entries.join(moved, "seq", "left").withColumn("uri", F.coalesce("to.to_uri", "uri")).withColumn("filename", F.coalesce("to.to_file", "filename")).drop("to")

    def tombstones(self, state: dict | None = None) -> DataFrame | None:
        """(seq) of blocks that are gone; None if there are none."""
        paths = (state or self._state())["gone"]
        return self.spark.read.schema("seq bigint").parquet(*paths).distinct() if paths else None

    def _visible(self, state: dict) -> DataFrame:
        """Log entries that a read may see: replacements count from the generation that names them."""
        waits = F.col("batch_id").startswith("replace-")
        return self.log.entries().where(~waits | F.col("batch_id").isin(*state["replaced"]) if state["replaced"] else ~waits)

    def handles(self, state: dict | None = None) -> DataFrame:
        """Entries of the committed blocks that are not gone, with the files that hold them now; kept for the readers of
        one state of log and generation."""
        current = state is None
        state = state or self._state()
        key = ("handles", state["number"], tuple(sorted(self.log.heads().items())))
        if key in self._known:
            return self._known[key]
        out = self._placed(self._visible(state), state)
        gone = self.tombstones(state)
        out = out.join(gone, "seq", "left_anti") if gone is not None else out
        if current:
            for old in [k for k in self._known if k[0] in ("handles", "table", "handle table")]:
                if old[0] == "handles":
                    self._known[old].unpersist()
                del self._known[old]
            self._known[key] = out = out.persist(StorageLevel.MEMORY_AND_DISK)
        return out

    def handle_table(self) -> str:
        """Path of (seq, uri, filename) of the committed blocks, written once for each state of log and generation."""
        handles = self.handles()
        key = ("handle table", *next(k for k in self._known if k[0] == "handles")[1:])
        if key not in self._known:
            self._known[key] = path = f"{self.root}/index/handles-{uuid.uuid4().hex[:10]}"
            handles.select("seq", "uri", "filename").repartitionByRange("seq").sortWithinPartitions("seq").write.parquet(path)
        return self._known[key]

    def _opener(self, seqs: list[int]) -> DataFrame:
        """Rows of the files that hold a few blocks: the log says which."""
        rows = self.handles().where(F.col("seq").isin(*seqs)).select("uri", "filename").distinct().collect()  # as few as the blocks
        return self._read_blocks(sorted({f"{r.uri}/{f}" for r in rows for f in r.filename.split(";")}))

    def table(self) -> BlockTable:
        """The committed view: only what the log names, without tombstoned blocks."""
        state, handles = self._state(), self.handles()
        key = ("table", *next(k for k in self._known if k[0] == "handles")[1:])
        if key in self._known:
            return self._known[key]
        uris = [r.uri for r in handles.select("uri").distinct().collect()]  # one per batch
        rows, gone = self._read_blocks(uris), self.tombstones(state)
        if gone is not None:
            few = [r.seq for r in gone.limit(FEW + 1).collect()]
            rows = rows.where(~F.col("_seq").isin(*few)) if len(few) <= FEW else rows.join(gone.withColumnRenamed("seq", "_seq"), "_seq", "left_anti")
        table = make_table(self.spec.name, rows, [f.name for f in self.spec.indexed])
        offsets = self.offsets()
        logged = handles.select(F.lit(0).alias("zone"), "seq")
        heads = self.log.heads()
        self._known[key] = replace(table, index=self.index(), logged=logged, offsets=offsets, parts=self.log.parts, indexed_to=offsets.get(0, -1) if self.log.parts == 1 else max(offsets.values(), default=-1), head=max(heads.values()), zoning=self._zoning(state), opener=self._opener)
        return self._known[key]

    def lookup(self, predicate: Predicate, consistency: str = "committed", version: int | None = None, path: str = "auto", partition: Predicate | None = None, dedup_on: list[str] | None = None, orphan_rule: str = "visit") -> DataFrame:
        found = self.table().lookup(predicate, consistency, version, path, partition, orphan_rule)
        return dedup(found, dedup_on, "exact") if dedup_on else found

    def read_committed_view(self) -> DataFrame:
        return self.table().blocks

    def unlogged(self) -> DataFrame:
        """Rows that were stored but whose log entry was never written; no read sees them."""
        named = {r.uri for r in self._placed(self.log.entries(), self._state()).select("uri").distinct().collect()}
        return self._read_blocks([u for u in self.store.attempts() if u not in named])

    # --- state and upkeep

    def lag(self) -> dict[int, int]:
        """Blocks per log part that are committed and not yet indexed."""
        heads, offsets = self.log.heads(), self.offsets()
        return {p: max(0, (h - offsets.get(p, p - self.log.parts)) // self.log.parts) for p, h in heads.items()}

    def should_hydrate(self, every_blocks: int = 64, max_tail: int = 1024) -> bool:
        return CompactionPolicy(every_blocks, max_tail).due(sum(self.lag().values()))

    def marks(self) -> DataFrame:
        """Level marks of the index; erased blocks count as covered, as their numbers were."""
        index, zoning = self.index(), self._zoning()
        if index is None:
            return self.spark.createDataFrame([], "zone int, column string, level int, level_mark bigint")
        if zoning is None:
            logged = self.log.entries().select(F.lit(0).alias("zone"), "seq")
        else:
            uris = [r.uri for r in self._placed(self.log.entries(), self._state()).select("uri").distinct().collect()]
            logged = self._read_blocks(uris).select(zoning.column().alias("zone"), F.col("_seq").alias("seq")).distinct()
        return level_marks(index, logged)

    def stats(self) -> DataFrame:
        """(feed, rows, blocks, and per indexed column approximate distinct values and share of nulls)."""
        rows = self.table().blocks
        return rows.agg(F.count("*").alias("rows"), F.count_distinct("_seq").alias("blocks"), *[F.approx_count_distinct(f.name).alias(f"{f.name}_distinct") for f in self.spec.indexed], *[F.avg(F.col(f.name).isNull().cast("int")).alias(f"{f.name}_nulls") for f in self.spec.indexed]).withColumn("feed", F.lit(self.spec.name))

    def validate(self) -> dict[str, int]:
        """Violations by invariant; all must be 0."""
        index = self.index()
        if index is None:
            return {}
        out = {"marks": check_marks(self.marks()).count(), "reachability": check_reachability(index).count(), "parents": index.nodes.where(F.size("parents") > 1).count()}
        stored = index.entries.where("level = 0").select("column", "key", F.explode("ptrs").alias("seq"))
        table = self.table()
        true = None
        for c, key in table.key_columns().items():
            one = table.blocks.select(F.lit(c).alias("column"), key.alias("key"), F.col("_seq").alias("seq")).where("key is not null")
            true = one if true is None else true.unionByName(one)
        covered = true.where(~past(F.col("seq"), self.offsets(), self.log.parts)).distinct()
        out["missing_entries"] = covered.join(stored, ["column", "key", "seq"], "left_anti").count()
        return out

    def _note(self, tag: str, rows: DataFrame) -> str:
        path = f"{self.root}/index/{tag}-{uuid.uuid4().hex[:10]}"
        rows.write.parquet(path)
        return path

    def replace_blocks(self, old: DataFrame, rows: DataFrame, request: str, part: int = 0, fail_at: str | None = None) -> bool:
        """Commit rows as new blocks in the place of old(seq); blocks stay immutable. Whether anything was left to do.

        The new blocks are logged first but stay invisible until the generation that tombstones the old ones names the
        request too, so readers see either all of the old or all of the new. The request's name makes a repetition after
        a crash ("publish") go on where it stopped.
        """
        batch = f"replace-{request}"
        state = self._state()
        if batch in state["replaced"]:
            return False
        staged = rows.drop("_log_part", "p_time")
        if not staged.isEmpty():
            self.ingest(staged, order=["_seq", "_row"], batch_id=batch, part=part)
        if fail_at == "publish":
            raise InjectedFailure("stopped before the replacement was published")
        self._publish(state, gone=[*state["gone"], self._note("gone", old.select("seq"))], replaced=[*state["replaced"], batch])
        self.hydrate()
        return True

    def expire(self, older_than: str) -> int:
        """Tombstone blocks whose time partition is before a day; the number of blocks that go."""
        if not self.spec.time_partition:
            raise ValueError("retention needs a time partition")
        state = self._state()
        old = self.table().blocks.groupBy(F.col("_seq").alias("seq")).agg(F.max("p_time").alias("last")).where(F.col("last") < older_than)
        path = self._note("gone", old.select("seq"))
        n = self.spark.read.parquet(path).count()
        if n:
            self._publish(state, gone=[*state["gone"], path])
        return n

    def _rewrite(self, uris: list[str], name: str, codec: str | None = None, target_bytes: int | None = None) -> dict:
        """Lay the blocks of some folders, without those that are gone, into a new one: changes for the next generation.
        Numbers and log entries stay; a table of places says where the blocks are now."""
        state = self._state()
        rows, gone = self._read_blocks(uris), self.tombstones(state)
        if gone is not None:
            rows = rows.join(gone.withColumnRenamed("seq", "_seq"), "_seq", "left_anti")
        if target_bytes:
            rows = coalesce_chunks(rows, "_log_part", "_seq", F.lit(max(1, sum(self.store.files.bytes_under(u.rsplit("/", 1)[-1]) for u in uris) // max(1, rows.count()))), target_bytes)
        handles = self.store.append(rows, name, "p_time" if self.spec.time_partition else None, codec=codec, laid=bool(target_bytes))
        made = self.spark.createDataFrame([(h["seq"], h["uri"], h["filename"], state["number"] + 1) for h in handles], "seq bigint, to_uri string, to_file string, rewrite int")
        return {"placed": [*state["placed"], self._note("placed", made)]} if handles else {}

    def coalesce(self, target_bytes: int = 128 << 20) -> int:
        """Pack the blocks of many small batches into few large files; the number of batches packed."""
        sizes = self.handles().groupBy("uri").agg(F.sum("n_bytes").alias("n")).where(F.col("n") < target_bytes // 2).collect()  # one per batch
        if len(sizes) < 2:
            return 0
        state = self._state()
        self._publish(state, **self._rewrite([r.uri for r in sizes], "packed", target_bytes=target_bytes))
        return len(sizes)

    def retier(self, policy: TierPolicy, today: str) -> int:
        """Move batches whose newest row is cold into the cold tier: rewritten under a stronger codec, in folders of their
        own that a cheaper store can take. The number of batches moved."""
        last = self.handles().groupBy("uri").agg(F.max("last_at").alias("last_at")).where(~F.col("uri").contains("/batch=cold-"))
        cold = last.where(policy.tier("last_at", F.lit(today).cast("date")) == "cold").collect()  # one per batch
        if cold:
            state = self._state()
            self._publish(state, **self._rewrite([r.uri for r in cold], "cold", codec="gzip"))
        return len(cold)

    def vacuum(self, keep_generations: int = 2) -> dict[str, int]:
        """Make deletions real: blocks that are gone leave their files (the rest of a shared folder is written anew) and
        their keys leave the index; then folders that neither log nor a kept generation needs, and older generations, are
        deleted. With keep_generations=1 nothing of an erased value is left on disk afterwards."""
        state, purged = self._state(), 0
        if len(state["gone"]) > state["purged"]:
            gone = self.tombstones(state)
            held = self._placed(self.log.entries(), state).join(gone, "seq", "left_semi").select("uri").distinct()
            present = {u.rsplit("/", 1)[-1] for u in self.store.attempts()}
            uris = [r.uri for r in held.collect() if r.uri.rsplit("/", 1)[-1] in present]  # batches that hold such blocks
            changes = self._rewrite(uris, "kept") if uris else {}
            index = self.index()
            if index is not None:
                changes |= purge(index, gone).describe()
            self._publish(state, **changes, purged=len(state["gone"]))
            purged = len(uris)
        names = self._generations()
        live, kept = set(), set()
        for n in names[-keep_generations:] or [None]:
            gen = self._state(n)
            own = self._placed(self.log.entries(), gen)
            if gen["purged"] == len(gen["gone"]) and gen["gone"]:
                own = own.join(self.tombstones(gen), "seq", "left_anti")
            live |= {r.uri for r in own.select("uri").distinct().collect()}
            paths = (*gen["segments"], gen["open"], *gen["manifests"], gen["waiting"], gen["stats"], gen["blooms"], *gen["gone"], *gen["placed"])
            kept |= {p.removeprefix(f"{self.root}/index/").split("/")[0] for p in paths if p}
        kept |= {v.rsplit("/", 1)[-1] for k, v in self._known.items() if k[0] == "handle table"}
        orphans = [u for u in self.store.attempts() if u not in live]
        for u in orphans:
            self.store.drop(u)
        old = [n for n in self.files.names("index") if n != "_gen" and n not in kept]
        for n in old:
            self.files.delete(f"index/{n}")
        for n in names[:-keep_generations]:
            self.files.delete(f"index/_gen/{n}")
        self.files.delete("aside")
        return {"data": len(orphans), "generations": len(names[:-keep_generations]), "segments": len(old), "purged": purged}

    def wait_indexed(self, seconds: float = 30.0) -> bool:
        end = time.time() + seconds
        while time.time() < end:
            if not any(self.lag().values()):
                return True
            time.sleep(0.1)
        return False
