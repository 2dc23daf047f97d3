"""Folders that all executors share, durable intermediate results, and Hadoop file operations from the driver."""

from __future__ import annotations

import atexit
import json
import shutil
import tempfile
import uuid

from pyspark import cloudpickle
from pyspark.sql import DataFrame, SparkSession

import blocktrail

# Functions sent to Python workers travel by value, so executors need no copy of the package.
cloudpickle.register_pickle_by_value(blocktrail)

_OWN_ROOT: list[str] = []


def shared_root(spark: SparkSession) -> str:
    """The session's spark.checkpoint.dir; one of our own only where it is unset and all runs in this process."""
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


def scratch_path(spark: SparkSession, tag: str) -> str:
    return f"{shared_root(spark)}/blocktrail/{tag}-{uuid.uuid4().hex}"


def materialise(df: DataFrame, tag: str, partition_by: tuple[str, ...] = (), path: str | None = None) -> DataFrame:
    """Write once, read back: lineage ends at files that any executor can reread."""
    spark = df.sparkSession
    path = path or scratch_path(spark, tag)
    df.write.partitionBy(*partition_by).parquet(path)
    return spark.read.schema(df.schema).parquet(path)


class Files:
    """Small driver-side file operations on whatever file system a path names."""

    def __init__(self, spark: SparkSession, root: str):
        self._jvm = spark.sparkContext._jvm
        self.root = root.rstrip("/")
        self._fs = self._path("").getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())

    def _path(self, name: str):
        return self._jvm.org.apache.hadoop.fs.Path(f"{self.root}/{name}" if name else self.root)

    def exists(self, name: str) -> bool:
        return self._fs.exists(self._path(name))

    def names(self, folder: str) -> list[str]:
        return sorted(s.getPath().getName() for s in self._fs.listStatus(self._path(folder))) if self.exists(folder) else []

    def create(self, name: str, text: str) -> bool:
        """Create if absent, in one step; False if the name is taken."""
        try:
            out = self._fs.create(self._path(name), False)
        except Exception as e:  # the JVM says FileAlreadyExists in its own class
            if "already exists" in str(e) or "FileAlreadyExists" in str(e):
                return False
            raise
        out.write(bytearray(text.encode()))
        out.close()
        return True

    def read(self, name: str) -> str:
        stream = self._fs.open(self._path(name))
        try:
            return bytes(self._jvm.org.apache.commons.io.IOUtils.toByteArray(stream)).decode()
        finally:
            stream.close()

    def rename(self, old: str, new: str) -> bool:
        self._fs.mkdirs(self._path(new).getParent())
        return self._fs.rename(self._path(old), self._path(new))

    def delete(self, name: str) -> bool:
        return self._fs.delete(self._path(name), True)

    def bytes_under(self, name: str) -> int:
        return self._fs.getContentSummary(self._path(name)).getLength() if self.exists(name) else 0

    def create_json(self, name: str, value: dict) -> bool:
        return self.create(name, json.dumps(value, sort_keys=True))

    def read_json(self, name: str) -> dict:
        return json.loads(self.read(name))
