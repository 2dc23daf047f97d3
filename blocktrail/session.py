"""Sessions: a local builder for tests, SQL views over an index, and a journal that replays."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession

from blocktrail.plans.build import Index
from blocktrail.scratch import Files


def local_session(cores: int = 4, partitions: int = 8, **conf: str) -> SparkSession:
    builder = SparkSession.builder.master(f"local[{cores}]").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.shuffle.partitions", str(partitions)).config("spark.sql.session.timeZone", "UTC")
    for k, v in conf.items():
        builder = builder.config(k, v)
    return builder.getOrCreate()


def register_views(index: Index, log: DataFrame | None = None, marks: DataFrame | None = None, prefix: str = "") -> list[str]:
    """The index is data: entries, nodes, marks and the log as plain views for any SQL."""
    views = {"ix_entries": index.entries, "ix_nodes": index.nodes, "ix_marks": marks, "plog": log}
    made = []
    for name, df in views.items():
        if df is not None:
            df.createOrReplaceTempView(prefix + name)
            made.append(prefix + name)
    return made


class SessionJournal:
    """Logs every statement of a session; a new session runs them again in order."""

    def __init__(self, spark: SparkSession, root: str, session: str, pool: str | None = None, idle_seconds: float = 3600):
        self.spark, self.files, self.session, self.idle = spark, Files(spark, root), session, idle_seconds
        self.used = time.time()
        if pool:
            spark.sparkContext.setLocalProperty("spark.scheduler.pool", pool)

    def run(self, sql: str) -> DataFrame:
        if self.expired():
            raise TimeoutError(f"session {self.session} expired")
        n = len(self.files.names(self.session))
        out = self.spark.sql(sql)
        self.files.create_json(f"{self.session}/{n:08d}.json", {"sql": sql, "at": time.time()})
        self.used = time.time()
        return out

    def expired(self) -> bool:
        return time.time() - self.used > self.idle

    def statements(self) -> list[str]:
        return [self.files.read_json(f"{self.session}/{n}")["sql"] for n in self.files.names(self.session)]

    def replay(self) -> tuple[SparkSession, DataFrame | None]:
        """A fresh session with the same statements run, and the last result."""
        fresh, last = self.spark.newSession(), None
        for sql in self.statements():
            last = fresh.sql(sql)
        return fresh, last
