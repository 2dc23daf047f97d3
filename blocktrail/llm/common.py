"""What the operators share: tables, durable intermediate results, words, Arrow helpers."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid
from collections.abc import Callable, Iterator
from contextlib import contextmanager

import pyarrow as pa
from pyspark import cloudpickle
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

import blocktrail

# Functions sent to Python workers travel by value, so executors need no copy of the package.
cloudpickle.register_pickle_by_value(blocktrail)

#: White space of every contract: space and U+0009 to U+000D.
BLANKS = " \t\n\x0b\x0c\r"
#: One word, as a Java and RE2 pattern.
WORD = r"[^\x20\x09-\x0D]+"
_OWN_ROOT: list[str] = []


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_root(spark: SparkSession) -> str:
    """The folder all executors share: the session's spark.checkpoint.dir; one of our own only where it is unset and all
    runs in this process."""
    sc = spark.sparkContext
    told = sc.getConf().get("spark.checkpoint.dir") or sc.getCheckpointDir()
    if told:
        return told.rstrip("/")
    if not sc.master.startswith("local") or sc.master.startswith("local-cluster"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
    if not _OWN_ROOT:
        _OWN_ROOT.append(tempfile.mkdtemp(prefix="blocktrail-"))
        atexit.register(shutil.rmtree, _OWN_ROOT[0], ignore_errors=True)
    return f"file://{_OWN_ROOT[0]}"


def materialise(df: DataFrame, tag: str) -> DataFrame:
    """Write df once to the shared folder and read it back: lineage ends there and any executor can reread it."""
    spark = df.sparkSession
    path = f"{shared_root(spark)}/llm/{tag}-{uuid.uuid4().hex}"
    for written in _SCOPES:
        written.append(path)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


#: Open scopes: paths that were written since each began.
_SCOPES: list[list[str]] = []


@contextmanager
def scratch_scope(spark: SparkSession) -> Iterator[Callable[[DataFrame, str], DataFrame]]:
    """What operators write aside inside the block goes when it ends; what is handed to the yielded function is written
    for good. For a caller that has its result and needs the steps no more."""
    mine: list[str] = []
    kept: set[str] = set()
    _SCOPES.append(mine)

    def keep(df: DataFrame, tag: str) -> DataFrame:
        out = materialise(df, tag)
        kept.add(mine[-1])
        return out

    try:
        yield keep
    finally:
        _SCOPES.remove(mine)
        jvm, conf = spark.sparkContext._jvm, spark.sparkContext._jsc.hadoopConfiguration()
        for path in mine:
            if path not in kept:
                place = jvm.org.apache.hadoop.fs.Path(path)
                place.getFileSystem(conf).delete(place, True)


def utf8(column: Column | str) -> Column:
    """The text's bytes; null counts as empty."""
    c = F.col(column) if isinstance(column, str) else column
    return F.coalesce(c.cast("string"), F.lit("")).cast("binary")


#: Rows and bytes of an Arrow batch: long texts would otherwise meet by the ten thousand on both sides of the pipe.
BATCH_ROWS, BATCH_BYTES = 1000, 8 << 20


def small_batches(df: DataFrame) -> DataFrame:
    """df, after lowering the session's Arrow batches to these sizes where they are larger (a run-time setting)."""
    conf = df.sparkSession.conf
    if int(conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")) > BATCH_ROWS:
        conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(BATCH_ROWS))
    told = conf.get("spark.sql.execution.arrow.maxBytesPerBatch").rstrip("b")
    if not told.isdigit() or int(told) > BATCH_BYTES:
        conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(BATCH_BYTES))
    return df


def slices(batches: Iterator[pa.RecordBatch], rows: int = 256) -> Iterator[pa.RecordBatch]:
    """Small slices, so that Python never holds objects for a whole Arrow batch."""
    for batch in batches:
        for start in range(0, batch.num_rows, rows):
            yield batch.slice(start, rows)


def arrow_map(df: DataFrame, rows: Callable[[pa.RecordBatch], dict], schema: str, per: int = 256) -> DataFrame:
    """mapInArrow by a function from a small batch to columns; schema is Spark DDL of bigint, int, double, string,
    boolean, binary and arrays of bigint."""
    kinds = {"bigint": pa.int64(), "int": pa.int32(), "double": pa.float64(), "string": pa.string(), "boolean": pa.bool_(), "binary": pa.binary(), "array<bigint>": pa.list_(pa.int64()), "array<int>": pa.list_(pa.int32()), "array<double>": pa.list_(pa.float64())}
    fields = [f.strip().split(" ", 1) for f in schema.split(",")]
    target = pa.schema([(name, kinds[kind.strip()]) for name, kind in fields])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches, per):
            made = rows(part)
            yield pa.RecordBatch.from_arrays([v if isinstance(v, (pa.Array, pa.ChunkedArray)) else pa.array(v, f.type) for v, f in ((made[f.name], f) for f in target)], schema=target)

    return small_batches(df).mapInArrow(run, schema)
