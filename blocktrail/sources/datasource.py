"""A relation with secondary indexes: a Python data source that consults the index while the query is planned.

The reader gets the pushed equality and IN filters, walks the forest over the index files with PyArrow, and plans one
partition per data file that holds candidate blocks; Spark applies all filters again above the scan. Big reads go
through Feed.lookup, which reads Parquet natively.
"""

from __future__ import annotations

import json
from collections.abc import Iterator, Sequence

import pyarrow as pa
import pyarrow.dataset as ds
import pyarrow.fs as pafs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualNullSafe, EqualTo, In, InputPartition
from pyspark.sql.types import StructType

from blocktrail.functions.hashing import hash_text
from blocktrail.functions.keys import encode_literal


def _where(path: str) -> tuple[pafs.FileSystem, str]:
    return pafs.FileSystem.from_uri(path) if "://" in path or path.startswith("file:") else (pafs.LocalFileSystem(), path)


def _dataset(path: str) -> ds.Dataset:
    fs, inner = _where(path)
    return ds.dataset(inner, filesystem=fs, format="parquet", partitioning="hive")


class FilePartition(InputPartition):
    def __init__(self, path: str, seqs: list[int] | None):
        self.path, self.seqs = path, seqs


class BlockReader(DataSourceReader):
    def __init__(self, schema: StructType, options: dict):
        self.schema_, self.options = schema, options
        self.wanted: list[tuple[str, list]] = []

    def pushFilters(self, filters: list) -> Iterator:
        for f in filters:
            if isinstance(f, (EqualTo, EqualNullSafe)) and f.value is not None:
                self.wanted.append((f.attribute[0], [f.value]))
            elif isinstance(f, In):
                self.wanted.append((f.attribute[0], list(f.value)))
            yield f  # all of them are applied again above: hashed levels may name blocks without a match

    # --- planning

    def _walk(self, column: str, keys: list[str]) -> set[int]:
        """Frontier walk for one column: orphans of every level by hashed key, hits down to the leaves. Of the node rows
        only the column's top level and what waits below it are read."""
        told = json.loads(self.options["index"])
        parts = [d for p in told["entries"] if "level" in (d := _dataset(p)).schema.names]
        orphans: dict[int, set[str]] = {}
        mine = ds.field("column") == column
        tops = [_dataset(p).to_table(filter=mine & (ds.field("level") == told["levels"]), columns=["node_id", "level"]) for p in told["manifests"] if "level" in _dataset(p).schema.names]
        waits = _dataset(told["waiting"]).to_table(filter=mine, columns=["node_id", "level"])
        for node, level in (r for t in (*tops, waits) for r in zip(*(t.column(c).to_pylist() for c in ("node_id", "level")))):
            orphans.setdefault(level, set()).add(node)
        hits: dict[str, set[str]] = {}
        out: set[int] = set()
        for level in range(told["levels"], -1, -1):
            by_hash: dict[str, set[str]] = {}
            for k in keys:
                by_hash.setdefault(hash_text(k, level, told["moduli"], told["family"]), set()).add(k)
            wanted = mine & (ds.field("level") == level) & ds.field("key").isin(list(by_hash))
            held = [part.to_table(filter=wanted, columns=["node_id", "key", "ptrs" if level == 0 else "children"]) for part in parts]
            rows = [(*r, by_hash[r[1]] if r[0] in orphans.get(level, ()) else by_hash[r[1]] & hits.get(r[0], set())) for t in held for r in zip(*(c.to_pylist() for c in t.columns))]
            rows = [r for r in rows if r[3]]
            if level == 0:
                out.update(s for r in rows for s in r[2])
                break
            down = {}
            if told["mode"] == "set" and rows:
                ids = ds.field("node_id").isin(sorted({r[0] for r in rows}))
                for p in told["manifests"]:
                    t = _dataset(p).to_table(filter=mine & (ds.field("level") == level) & ids, columns=["node_id", "children"])
                    down |= dict(zip(t.column("node_id").to_pylist(), t.column("children").to_pylist()))
            hits = {}
            for node, _, children, asked in rows:
                for child in down.get(node, children):
                    hits.setdefault(child, set()).update(asked)
        return out

    def partitions(self) -> Sequence[InputPartition]:
        kinds = {f.name: f.dataType for f in self.schema_.fields}
        indexed = set(json.loads(self.options["indexed"]))
        seqs: set[int] | None = None
        for column, values in self.wanted:
            if column in indexed and column in kinds and self.options.get("index"):
                keys = [k for v in values if (k := encode_literal(v, kinds[column])) is not None]
                found = self._walk(column, keys)
                seqs = found if seqs is None else seqs & found
        handles = _dataset(self.options["handles"])
        parts, offsets = int(self.options["parts"]), {int(p): s for p, s in json.loads(self.options["offsets"]).items()}
        committed = self.options["consistency"] == "committed"
        picked = ds.field("seq").isin(sorted(seqs)) if seqs is not None else None
        if picked is not None and committed:  # committed reads take what the index does not cover
            picked = picked | (ds.field("seq") > min(offsets.get(p, -1) for p in range(parts)))
        files: dict[str, list[int]] = {}
        rows = handles.to_table(filter=picked, columns=["seq", "uri", "filename"])
        for seq, uri, names in zip(*(c.to_pylist() for c in rows.columns)):
            if not committed and seq > offsets.get(seq % parts, -1):
                continue  # a snapshot ends where the index does
            for name in names.split(";"):
                files.setdefault(f"{uri}/{name}", []).append(seq)
        return [FilePartition(p, own) for p, own in sorted(files.items())] or [FilePartition("", [])]

    def read(self, partition: FilePartition) -> Iterator[pa.RecordBatch]:
        if not partition.path:
            return
        names = [f.name for f in self.schema_.fields]
        fs, inner = _where(partition.path)
        data = ds.dataset(inner, filesystem=fs, format="parquet")
        picked = ds.field("_seq").isin(partition.seqs) if partition.seqs is not None else None
        have = [n for n in names if n in data.schema.names]
        for batch in data.to_batches(columns=have, filter=picked):
            if batch.num_rows:
                yield batch


class BlockSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "blocktrail"

    def schema(self) -> str:
        return self.options["schema"]

    def reader(self, schema: StructType) -> DataSourceReader:
        return BlockReader(schema, dict(self.options))


def feed_options(spark: SparkSession, feed, consistency: str = "committed", columns: list[str] | None = None) -> dict[str, str]:
    """Everything the reader needs while planning: where the index lies, where the table of the log's handles lies, and up
    to which block the index reaches."""
    state = feed._state()
    kept = [f for f in feed.spec.schema.fields if columns is None or f.name in columns]
    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in kept)
    out = {"schema": fields + ", `_seq` bigint", "handles": feed.handle_table(), "indexed": json.dumps([f.name for f in feed.spec.indexed]), "parts": str(feed.log.parts), "offsets": json.dumps(state["offsets"]), "consistency": consistency}
    if state["manifests"]:
        out["index"] = json.dumps({"entries": [*state["segments"], *([state["open"]] if state["open"] else [])], "manifests": state["manifests"], "waiting": state["waiting"], "levels": state["levels"], "mode": state["mode"], "moduli": state["hashing"]["moduli"], "family": state["hashing"]["family"]})
    return out


def feed_view(spark: SparkSession, feed, name: str, consistency: str = "committed", columns: list[str] | None = None) -> str:
    """Register a feed as a temporary view of the data source; SQL on it uses the index without saying so. columns, if
    told, are all that the view has and all that its scans decode."""
    load(spark, feed, consistency, columns).createOrReplaceTempView(name)
    return name


def load(spark: SparkSession, feed, consistency: str = "committed", columns: list[str] | None = None) -> DataFrame:
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(BlockSource)
    return spark.read.format("blocktrail").options(**feed_options(spark, feed, consistency, columns)).load()
