"""Sharding along a Hilbert curve over several metadata dimensions, with DataFrame functions only."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from blocktrail.llm.common import materialise


def curve_tables(dims: int) -> tuple[list[int], list[int]]:
    """(digit, next state) by state * 2**dims + corner. A state is the entry corner and the axis of a sub-cube; corners
    are visited in Gray-code order, turned into the frame of the state."""
    n, size = dims, 1 << dims

    def turn(x: int, by: int) -> int:
        by %= n
        return ((x << by) | (x >> (n - by))) & (size - 1)

    def rank(code: int) -> int:
        out = 0
        while code:
            out, code = out ^ code, code >> 1
        return out

    def trailing_ones(x: int) -> int:
        return (~x & (x + 1)).bit_length() - 1

    digit, follow = [], []
    for entry in range(size):
        for axis in range(n):
            for corner in range(size):
                w = rank(turn(corner ^ entry, n - (axis + 1)))
                even = max(0, (w - 1) // 2 * 2)
                start = even ^ (even >> 1)
                step = 0 if w == 0 else trailing_ones(w - 1 if w % 2 == 0 else w) % n
                digit.append(w)
                follow.append((entry ^ turn(start, axis + 1)) * n + (axis + step + 1) % n)
    return digit, follow


def hilbert_index(cells: list[Column], bits: int) -> Column:
    """Position on the curve of a cell whose coordinates have that many bits."""
    size = 1 << len(cells)
    digit, follow = (F.array(*[F.lit(x).cast("bigint") for x in t]) for t in curve_tables(len(cells)))
    cells = [c.cast("bigint") for c in cells]

    def step(acc: Column, weight: Column) -> Column:
        corner = sum((F.when(c.bitwiseAND(weight) != 0, 1 << j).otherwise(0) for j, c in enumerate(cells)), F.lit(0))
        at = (acc["state"] * size + corner).cast("int")
        return F.struct(F.get(follow, at).alias("state"), (acc["index"] * size + F.get(digit, at)).alias("index"))

    weights = F.array(*[F.lit(1 << b).cast("bigint") for b in reversed(range(bits))])
    zero = F.struct(F.lit(0).cast("bigint").alias("state"), F.lit(0).cast("bigint").alias("index"))
    return F.aggregate(weights, zero, step, lambda a: a["index"])


def _ordinal(column: Column, shared: int) -> Column:
    """The four bytes after a prefix that all values share, as a number in byte order."""
    return F.conv(F.rpad(F.hex(F.substring(column.cast("binary"), shared + 1, 4)), 8, "0"), 16, 10).cast("bigint")


def text_cells(df: DataFrame, columns: list[str], bits: int) -> dict[str, Column]:
    """Order-preserving cells of text columns: even steps between the smallest and the largest value, behind their
    common prefix. One pass over these columns alone; null goes to cell 0."""
    ends = df.agg(*[f(F.col(f"`{c}`").cast("string")).alias(f"{c}/{k}") for c in columns for k, f in (("low", F.min), ("high", F.max))]).first()
    cells = {}
    for c in columns:
        low, high = ((ends[f"{c}/{k}"] or "").encode() for k in ("low", "high"))
        shared = next((i for i, (a, b) in enumerate(zip(low, high)) if a != b), min(len(low), len(high)))
        first, last = (int.from_bytes(x[shared : shared + 4].ljust(4, b"\0"), "big") for x in (low, high))
        step = F.floor((_ordinal(F.col(f"`{c}`").cast("string"), shared) - first) * (1 << bits) / (last - first + 1))
        cells[c] = F.coalesce(F.least(F.greatest(step, F.lit(0)), F.lit((1 << bits) - 1)), F.lit(0)).cast("bigint")
    return cells


def log_cell(value: Column, bits: int) -> Column:
    """Half-octaves of a count; null and negatives go to cell 0."""
    return F.least(F.floor(F.log2(F.greatest(F.coalesce(value, F.lit(0)), F.lit(0)) + 1) * 2), F.lit((1 << bits) - 1)).cast("bigint")


def hilbert_shards(docs: DataFrame, shards: int, size: Column, ties: list[Column], text_dims: tuple[str, ...] = ("source", "lang"), bits: int = 6) -> DataFrame:
    """All rows and columns of docs plus curve_index, shard int and slot bigint, in shard and slot order.

    Rows are sorted by the index on the curve through (text_dims..., size), then by ties, and cut into runs whose
    counts differ by one at most; slot counts from 0 in each. The order is total up to rows that agree in all of these,
    which are interchangeable, so reruns agree. Null values and texts have cells of their own (0); an empty table gives
    no rows; columns of docs named like the three new ones are replaced. The range sort is written once to the shared
    folder; a row's rank is its place in its file plus the rows of the files before, so nothing passes a single task
    but one count per sorted partition.
    """
    kept = [c for c in docs.columns if c not in ("curve_index", "shard", "slot", "sorted_at")]
    docs = docs.select(*[F.col(f"`{c}`") for c in kept])
    cells = text_cells(docs, list(text_dims), bits)
    # size and ties are bound before the sort, under names of our own
    keyed = docs.withColumns({"sorted_by_size": size} | {f"sorted_by_{i}": t for i, t in enumerate(ties)})
    keyed = keyed.withColumn("curve_index", hilbert_index([*(cells[c] for c in text_dims), log_cell(F.col("sorted_by_size"), bits)], bits))
    order = ["curve_index", *[f"sorted_by_{i}" for i in range(len(ties))]]
    laid = keyed.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("sorted_at", F.monotonically_increasing_id())
    laid = materialise(laid.select(*[F.col(f"`{c}`") for c in kept], "curve_index", "sorted_at"), "curve")
    part = F.shiftrightunsigned("sorted_at", 33)
    counts = laid.groupBy(part.alias("part")).agg(F.count("*").alias("n"))
    before = counts.select("part", (F.sum("n").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, 0)) - F.col("n")).alias("before"), F.sum("n").over(Window.partitionBy()).alias("total"))
    # one row per sorted partition, so its size is bounded by the number of tasks
    ranked = laid.join(F.broadcast(before), part == F.col("part")).withColumn("rank", F.col("before") + F.col("sorted_at").bitwiseAND(F.lit((1 << 33) - 1)))
    shard = F.floor(F.col("rank") * shards / F.col("total")) if shards == 1 else F.expr(f"rank * {shards} div total")
    first = F.expr(f"(shard * total + {shards - 1}) div {shards}")
    out = ranked.withColumn("shard", shard.cast("int")).withColumn("slot", (F.col("rank") - first).cast("bigint"))
    return out.select(*[F.col(f"`{c}`") for c in kept], "curve_index", "shard", "slot")


def shard_digest(docs: DataFrame, shards: int = 24) -> DataFrame:
    raw = F.coalesce(F.col("text").cast("string"), F.lit(""))
    meta = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "source", "lang", (F.octet_length(raw) + 8).cast("bigint").alias("size"), F.crc32(raw.cast("binary")).alias("text_crc32"))
    laid = hilbert_shards(meta, shards, F.col("size"), [F.col("doc_id"), F.col("text_crc32")])
    return laid.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))
