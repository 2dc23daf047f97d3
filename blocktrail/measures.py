"""Cost and accuracy measures."""

from __future__ import annotations

import itertools
import resource
import time
from collections.abc import Callable, Iterator, Mapping
from contextlib import contextmanager

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from blocktrail.operators.scan import frontier_scan, nodes_accessed
from blocktrail.plans.access import LISTENERS
from blocktrail.plans.build import Index

@contextmanager
def recorded() -> Iterator[list[tuple[str, str, str]]]:
    """What lookups ask for while the block runs: (query number, table, column) per lookup and column."""
    log: list[tuple[str, str, str]] = []
    count = itertools.count()

    def tell(table: str, columns: list[str], plan, few) -> None:
        n = next(count)
        log.extend((f"q{n}", table, c) for c in columns)

    LISTENERS.append(tell)
    try:
        yield log
    finally:
        LISTENERS.remove(tell)


def footprint(feed, predicate) -> dict[str, int]:
    """Blocks, rows and bytes that a lookup's candidates hold, next to the feed's totals, all from the log's handles."""
    handles = feed.handles()
    sums = [F.count("*").alias("blocks"), F.coalesce(F.sum("n_rows"), F.lit(0)).alias("rows"), F.coalesce(F.sum("n_bytes"), F.lit(0)).alias("bytes")]
    total = handles.agg(*sums).first()
    part = handles.join(feed.table().candidates(predicate), "seq", "left_semi").agg(*sums).first()
    return {f"{k}_selected": part[k] for k in ("blocks", "rows", "bytes")} | {f"{k}_total": total[k] for k in ("blocks", "rows", "bytes")}


def selectivity(log: DataFrame) -> DataFrame:
    """log(query, class, blocks_selected, blocks_total[, rows_*, bytes_*]) with the share of blocks selected, and of rows
    and bytes where the log has them."""
    shares = {name: F.col(f"{unit}_selected") / F.col(f"{unit}_total") for unit, name in (("blocks", "share"), ("rows", "row_share"), ("bytes", "byte_share")) if f"{unit}_total" in log.columns}
    return log.withColumns(shares)


def ladder_seconds(index: Index) -> dict[str, float]:
    """Seconds of each step of the growth that made this forest: compactions, levels, manifest."""
    return dict(index.timings)


def selectivity_cdf(log: DataFrame, by: str = "class", exact: bool = True) -> DataFrame:
    share = selectivity(log)
    quantile = F.percentile if exact else F.percentile_approx
    return share.groupBy(by).agg(F.count("*").alias("queries"), quantile("share", F.lit(0.5)).alias("p50"), quantile("share", F.lit(0.95)).alias("p95"))


def io_reduction(log: DataFrame) -> DataFrame:
    return selectivity(log).withColumn("saved", 1 - F.col("share"))


def level_sizes(index: Index) -> DataFrame:
    """(column, level, nodes, entries, keys, ptrs, bytes, orphans)."""
    keys = index.entries.groupBy("column", "level").agg(F.count_distinct("key").alias("keys"))
    sizes = index.nodes.groupBy("column", "level").agg(F.count("*").alias("nodes"), F.sum("n_keys").alias("entries"), F.sum("n_ptrs").alias("ptrs"), F.sum("bytes").alias("bytes"), F.count_if(F.size("parents") == 0).alias("orphans"))
    return sizes.join(keys, ["column", "level"], "left")


def orphans_by_level(index: Index) -> DataFrame:
    return index.orphans().groupBy("column", "level").agg(F.count("*").alias("orphans"))


def id_bitmaps(rows: DataFrame, by: list[str], number: str) -> DataFrame:
    """(by, bucket, bits): the distinct whole numbers of each group, a bit each, in buckets of 32768 neighbours. Bitmaps unite
    bit by bit and count exactly, however many numbers there are; a group of nulls alone has one empty bitmap."""
    return rows.groupBy(*by, F.bitmap_bucket_number(number).alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(number)).alias("bits"))


def count_bitmaps(bitmaps: DataFrame, by: list[str], name: str) -> DataFrame:
    """(by, name): the distinct numbers of each group of united bitmaps."""
    united = bitmaps.groupBy(*by, "bucket").agg(F.bitmap_or_agg("bits").alias("bits"))
    return united.groupBy(*by).agg(F.sum(F.bitmap_count("bits")).alias(name))


def timed(step: Callable[[], object]) -> tuple[float, object]:
    start = time.perf_counter()
    out = step()
    return time.perf_counter() - start, out


def access_counts(index: Index, probes: DataFrame, rule: str = "frontier", blooms: DataFrame | None = None) -> DataFrame:
    return nodes_accessed(index, probes, rule, blooms).groupBy("probe_id", "column", "key").agg(F.sum("accessed").alias("nodes"))


def false_positive_blocks(index: Index, probes: DataFrame, truth: DataFrame) -> DataFrame:
    """Candidate (column, key, seq) without a match; truth(column, key, seq)."""
    return frontier_scan(index, probes).select("column", "key", "seq").join(truth, ["column", "key", "seq"], "left_anti")


def missing_blocks(index: Index, probes: DataFrame, truth: DataFrame) -> DataFrame:
    """Matches that no candidate covers: must be empty."""
    asked = truth.join(probes.select("column", "key").distinct(), ["column", "key"], "left_semi")
    return asked.join(frontier_scan(index, probes).select("column", "key", "seq"), ["column", "key", "seq"], "left_anti")


def tail_size(feed) -> DataFrame:
    """(blocks, rows) committed past the index."""
    from blocktrail.sources.plog import past

    entries = feed.log.entries().where(past(F.col("seq"), feed.offsets(), feed.log.parts))
    return entries.agg(F.count("*").alias("blocks"), F.coalesce(F.sum("n_rows"), F.lit(0)).alias("rows"))


def log_rate(log, seconds: float = 2.0) -> dict[str, float]:
    """Commits a second, one block each, over all parts in turn, and head look-ups a second."""
    done, end, n = 0, time.perf_counter() + seconds, 0
    heads = {p: log.head(p) for p in range(log.parts)}
    start = time.perf_counter()
    while time.perf_counter() < end:
        p = n % log.parts
        heads[p] += log.parts
        log.commit([{"seq": heads[p], "uri": "none", "filename": "none", "start_offset": 0, "length": 0, "n_rows": 0}], f"rate-{n}", p)
        done, n = done + 1, n + 1
    write = done / (time.perf_counter() - start)
    start, reads = time.perf_counter(), 0
    while time.perf_counter() - start < min(1.0, seconds):
        log.head(reads % log.parts)
        reads += 1
    return {"writes": write, "reads": reads / (time.perf_counter() - start)}


def commit_overhead(feed, df: DataFrame, order: list[str]) -> dict[str, float]:
    """Seconds of the data append alone and of the log append that follows it."""
    cut, _ = feed._chunked(df.select(*[f.name for f in feed.spec.fields]), order)
    start = feed.log.head() + feed.log.parts
    rows = cut.withColumn("_seq", F.col("_chunk") * feed.log.parts + F.lit(start)).drop("_chunk").withColumn("_log_part", F.lit(0))
    data, handles = timed(lambda: feed.store.append(rows, "overhead"))
    log, _ = timed(lambda: feed.log.commit(handles, "overhead"))
    return {"data": data, "log": log}


def duplicate_share(rows: DataFrame, keys: list[str]) -> float:
    r = rows.agg(F.count("*").alias("n"), F.count_distinct(*keys).alias("d")).first()
    return (r.n - r.d) / r.n if r.n else 0.0


def agent_stages(feed, raw: DataFrame, order: list[str], fail_first: bool = True) -> dict[str, float]:
    """Seconds of the stages of one agent chunk: parsing and filtering the raw lines, serialising and compressing the
    records, uploading them (data and log entry), and the retry after an upload that failed before its log entry."""
    from blocktrail.agent import agent_plan
    from blocktrail.scratch import materialise, scratch_path
    from blocktrail.sources.feed import InjectedFailure

    spark = raw.sparkSession
    plan = agent_plan(raw, feed.spec)
    out = {"processing": timed(lambda: plan.write.format("noop").mode("overwrite").save())[0]}
    seconds, kept = timed(lambda: materialise(plan, "agent", path=scratch_path(spark, "agent")))
    out["serialising"] = max(0.0, seconds - out["processing"])
    out["retry"] = 0.0
    if fail_first:
        def lost() -> None:
            try:
                feed.ingest(kept, order, batch_id="agent-chunk", fail_at="log")
            except InjectedFailure:
                pass

        out["retry"] = timed(lost)[0]
    out["upload"] = timed(lambda: feed.ingest(kept, order, batch_id="agent-chunk"))[0]
    return out


def agent_share(stages: Mapping[str, float], interval: float) -> float:
    return sum(stages.values()) / interval


def agent_resources(plan: DataFrame | Callable[[], object]) -> dict[str, float]:
    """What the agents that run a plan's partitions use: seconds of their cores (task time over all executors), that as
    a share of one core, and the CPU seconds and peak memory (MB) of the workers its rows pass, as their operating system
    counts them. Work that is no plan is measured in the driver's process."""
    if callable(plan):
        usage, start = resource.getrusage(resource.RUSAGE_SELF), time.perf_counter()
        plan()
        after, wall = resource.getrusage(resource.RUSAGE_SELF), max(time.perf_counter() - start, 1e-9)
        busy = after.ru_utime + after.ru_stime - usage.ru_utime - usage.ru_stime
        return {"cpu_seconds": busy, "cpu_share": busy / wall, "memory_mb": after.ru_maxrss / 1024}

    def watch(batches):
        import pyarrow as pa

        start, before = time.perf_counter(), resource.getrusage(resource.RUSAGE_SELF)
        rows = sum(b.num_rows for b in batches)
        after = resource.getrusage(resource.RUSAGE_SELF)
        cpu = after.ru_utime + after.ru_stime - before.ru_utime - before.ru_stime
        yield pa.RecordBatch.from_pydict({"rows": [rows], "cpu": [cpu], "wall": [time.perf_counter() - start], "mb": [after.ru_maxrss / 1024]})

    sc = plan.sparkSession.sparkContext._jsc.sc()

    def task_seconds() -> float:
        sc.listenerBus().waitUntilEmpty()
        found = sc.statusStore().executorList(False)
        return sum(found.apply(i).totalDuration() for i in range(found.size())) / 1000

    before, start = task_seconds(), time.perf_counter()
    told = plan.mapInArrow(watch, "rows bigint, cpu double, wall double, mb double").agg(F.sum("rows").alias("rows"), F.sum("cpu").alias("cpu"), F.max("mb").alias("mb")).first()
    wall = max(time.perf_counter() - start, 1e-9)
    busy = task_seconds() - before
    return {"rows": told.rows or 0, "worker_cpu_seconds": told.cpu or 0.0, "cpu_seconds": busy, "cpu_share": busy / wall, "memory_mb": told.mb or 0.0}


def bytes_moved(plan: DataFrame) -> int:
    """Bytes that the exchanges of a plan write, read from the metrics of the plan that ran."""
    execution = plan._jdf.queryExecution()
    execution.toRdd().count()
    total, stack = 0, [execution.executedPlan()]
    while stack:
        node = stack.pop()
        metrics = node.metrics()
        if "Exchange" in node.nodeName() and metrics.contains("shuffleBytesWritten"):
            total += metrics.apply("shuffleBytesWritten").value()
        if node.nodeName().startswith("AdaptiveSparkPlan"):
            stack.append(node.executedPlan())
        if node.nodeName().endswith("QueryStage"):
            stack.append(node.plan())
        stack += [node.children().apply(i) for i in range(node.children().size())]
    return total


def columns_queried(log: DataFrame) -> DataFrame:
    """(feed, columns, queries) of log(query, feed, column_name)."""
    return log.groupBy("feed").agg(F.count_distinct("column_name").alias("columns"), F.count_distinct("query").alias("queries"))


def column_cardinality(tables: Mapping[str, DataFrame], columns: list[tuple[str, str]], exact: bool = False) -> DataFrame:
    """(feed, column_name, n) distinct values: a sketch per column in one pass, or exactly (by 64-bit hashes of the values),
    where all columns of a table share one distinct exchange."""
    out = None
    for feed in dict.fromkeys(t for t, _ in columns):
        own = [c for t, c in columns if t == feed]
        if exact:
            values = F.explode(F.array(*[F.struct(F.lit(c).alias("column_name"), F.when(F.col(c).isNotNull(), F.xxhash64(F.col(c).cast("string"))).alias("h")) for c in own])).alias("e")
            rows = tables[feed].select(values).select("e.*").where("h is not null").distinct().groupBy("column_name").agg(F.count("*").alias("n"))
            rows = rows.sparkSession.createDataFrame([(c,) for c in own], "column_name string").join(rows, "column_name", "left").select(F.lit(feed).alias("feed"), "column_name", F.coalesce("n", F.lit(0)).cast("bigint").alias("n"))
        else:
            sums = tables[feed].agg(*[F.approx_count_distinct(c).alias(f"c{i}") for i, c in enumerate(own)])
            pairs = F.explode(F.array(*[F.struct(F.lit(feed).alias("feed"), F.lit(c).alias("column_name"), F.col(f"c{i}").alias("n")) for i, c in enumerate(own)]))
            rows = sums.select(pairs.alias("e")).select("e.*")
        out = rows if out is None else out.unionByName(rows)
    return out


def volume_grid(rows: DataFrame, feed: str, ts: str, grain: str = "hour") -> DataFrame:
    return rows.groupBy(feed, F.date_trunc(grain, ts).cast("timestamp_ntz").alias(grain)).agg(F.count("*").alias("n"))


def size_distribution(rows: DataFrame, feed: str, size: str) -> DataFrame:
    return rows.groupBy(feed).agg(F.count("*").alias("n"), F.round(F.percentile(size, 0.5), 4).alias("p50"), F.round(F.percentile(size, 0.95), 4).alias("p95"), F.max(size).alias("most"))


def touched_share(touched: DataFrame, total: int) -> float:
    """Share of all blocks that a set of queries read; touched(query, seq)."""
    return touched.select("seq").distinct().count() / max(1, total)


def cost_proxy(cpu_seconds: float, bytes_stored: int, bytes_moved: int, price: tuple[float, float, float] = (1.0, 1e-9, 1e-9)) -> float:
    return price[0] * cpu_seconds + price[1] * bytes_stored + price[2] * bytes_moved


def cost_of(feed, plan: DataFrame, price: tuple[float, float, float] = (1.0, 1e-9, 1e-9)) -> dict[str, float]:
    """The proxy for one run of a plan over a feed, from what is measured: CPU seconds of its workers, bytes that the feed
    keeps, bytes that the plan's exchanges write."""
    used, stored, moved = agent_resources(plan), feed.files.bytes_under("data") + feed.files.bytes_under("index"), bytes_moved(plan)
    return {"cpu_seconds": used["cpu_seconds"], "bytes_stored": stored, "bytes_moved": moved, "cost": cost_proxy(used["cpu_seconds"], stored, moved, price)}


def latency(work: Callable[[], DataFrame]) -> float:
    return timed(lambda: work().write.format("noop").mode("overwrite").save())[0]


def curve(shares: DataFrame, value: str = "share") -> DataFrame:
    """Distinct values with the share of rows up to each."""
    counted = shares.groupBy(value).agg(F.count("*").alias("n"))
    return counted.withColumn("cume", F.sum("n").over(Window.orderBy(value)) / F.sum("n").over(Window.partitionBy()))


def recommend(log: DataFrame, entries: Mapping[str, int]) -> list[tuple[str, float, str]]:
    """Columns worth an index: benefit is what all queries would have saved, cost its entries; with a reason in words.
    log(column_name, share)."""
    rows = log.groupBy("column_name").agg(F.sum(1 - F.col("share")).alias("saved"), F.count("*").alias("n")).collect()  # one per column
    ranked = sorted(((r.column_name, r.saved / max(1, entries.get(r.column_name, 1)), f"{r.n} queries on {r.column_name} would have skipped {r.saved / r.n:.0%} of the blocks each, for {entries.get(r.column_name, 0)} entries") for r in rows), key=lambda x: -x[1])
    return ranked
