"""Block storage: rows of a block side by side in Parquet, one folder per write attempt; handles; tiers and duplicates."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from blocktrail.scratch import Files


class BlockStore:
    def __init__(self, spark: SparkSession, root: str, codec: str = "zstd"):
        self.spark, self.root, self.codec = spark, f"{root}/data", codec
        self.files = Files(spark, self.root)

    def append(self, blocks: DataFrame, batch_id: str, time_column: str | None = None, partitions: int | None = None, clock: str | None = None, laid: bool = False, codec: str | None = None) -> list[dict]:
        """Write rows with _seq (and p_time) sorted by block and give one handle per block: the folder, the files in it
        that hold the block, rows, share of bytes, and the range of the clock column.

        Every attempt has a folder of its own that only its log entries name, so a failed one is never read. Rows that
        are laid in block order already are written as they come, without an exchange.
        """
        uri = f"{self.root}/batch={batch_id}-{uuid.uuid4().hex[:8]}"
        partition = [time_column] if time_column else []
        if not laid:
            blocks = blocks.repartition(partitions, *partition, "_seq") if partitions else blocks.repartitionByRange(*partition, "_seq")
        writer = blocks.sortWithinPartitions(*partition, "_seq", "_row").write.option("compression", codec or self.codec)
        (writer.partitionBy(*partition) if partition else writer).parquet(uri)
        at = F.col(clock).cast("string") if clock else F.lit(None).cast("string")
        stored = self.spark.read.schema(T.StructType([f for f in blocks.schema if f.name not in partition])).parquet(uri)
        stored = stored.select("_seq", "_row", at.alias("at"), F.col("_metadata.file_path").alias("file"), F.col("_metadata.file_size").alias("size"))
        # a row per block and file of this batch; a block lies in one file, or two at an edge
        rows = stored.groupBy("_seq", "file").agg(F.count("*").alias("n"), F.min("_row").alias("first"), F.min("at").alias("low"), F.max("at").alias("high"), F.max("size").alias("size")).collect()
        in_file: dict[str, int] = {}
        for r in rows:
            in_file[r.file] = in_file.get(r.file, 0) + r.n
        out: dict[int, dict] = {}
        for r in sorted(rows, key=lambda r: (r["_seq"], r["first"])):
            name = r.file.split(uri.rsplit("/", 1)[-1] + "/", 1)[-1]
            share = r["size"] * r.n // in_file[r.file]
            h = out.get(r["_seq"])
            if h is None:
                out[r["_seq"]] = {"seq": r["_seq"], "uri": uri, "filename": name, "start_offset": r["first"], "length": r.n, "n_rows": r.n, "n_bytes": share, "first_at": r.low, "last_at": r.high}
            else:
                h |= {"filename": f"{h['filename']};{name}", "length": h["length"] + r.n, "n_rows": h["n_rows"] + r.n, "n_bytes": h["n_bytes"] + share, "first_at": _ends(min, h["first_at"], r.low), "last_at": _ends(max, h["last_at"], r.high)}
        return list(out.values())

    def read(self, paths: list[str], schema: T.StructType) -> DataFrame | None:
        """Rows of folders or files in one scan; columns that an old batch lacks are null."""
        if not paths:
            return None
        whole = T.StructType([*schema.fields, T.StructField("batch", T.StringType())])
        return self.spark.read.option("basePath", self.root).schema(whole).parquet(*paths).drop("batch")

    def attempts(self) -> list[str]:
        return [f"{self.root}/{n}" for n in self.files.names("") if n.startswith("batch=")]

    def drop(self, uri: str) -> None:
        self.files.delete(uri.removeprefix(self.root + "/"))


def _ends(pick, a: str | None, b: str | None) -> str | None:
    known = [x for x in (a, b) if x is not None]
    return pick(known) if known else None


def dedup(rows: DataFrame, keys: list[str], mode: str = "none", event_time: str | None = None, delay: str = "10 minutes") -> DataFrame:
    """none keeps what at-least-once delivery brought; exact keeps one row per key; event_time does so in a stream, within
    the watermark."""
    if mode == "none":
        return rows
    if mode == "exact":
        return rows.dropDuplicates(keys)
    if mode == "event_time":
        return rows.withWatermark(event_time, delay).dropDuplicatesWithinWatermark(keys)
    raise ValueError(f"unknown mode {mode}")
