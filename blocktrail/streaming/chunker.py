"""A stateful chunker: a chunk closes after so many records or so much time, whichever comes first, per source."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql.streaming.stateful_processor import StatefulProcessor, StatefulProcessorHandle


class ChunkProcessor(StatefulProcessor):
    """Numbers records: (source, chunk, row). State per source: the open chunk, its records, and when it opened. Only
    three numbers are kept; records pass through at once.

    A timer closes the chunk of a source that has gone silent: when it fires, a row with closed = true and no record
    tells consumers that the chunk is complete, and the next record opens a new one.
    """

    def __init__(self, rows: int = 100, millis: int = 60_000, source: str = "source", ts: str = "ts", columns: tuple[str, ...] = (), timers: str | None = None):
        self.rows, self.millis, self.source, self.ts, self.columns, self.timers = rows, millis, source, ts, columns, timers

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.handle = handle
        self.state = handle.getValueState("open", "chunk bigint, held bigint, opened bigint, timer bigint")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        chunk, held, opened, timer = self.state.get() if self.state.exists() else (0, 0, -1, -1)
        for pdf in rows:
            pdf = pdf.sort_values(self.ts)
            at = pdf[self.ts].astype("datetime64[ms]").astype("int64").tolist()
            chunks = []
            for t in at:
                if held and (held >= self.rows or t - opened >= self.millis):
                    chunk, held = chunk + 1, 0
                if not held:
                    opened = t
                held += 1
                chunks.append(chunk)
            yield pdf.assign(chunk=chunks, closed=False)
        if self.timers:
            if timer >= 0:
                self.handle.deleteTimer(timer)
            timer = int(opened + self.millis if self.timers == "event" else timerValues.getCurrentProcessingTimeInMs() + self.millis)
            self.handle.registerTimer(timer)
        self.state.update((int(chunk), int(held), int(opened), int(timer)))

    def handleExpiredTimer(self, key, timerValues, expiredTimerInfo) -> Iterator[pd.DataFrame]:
        if not self.state.exists():
            return
        chunk, held, opened, _ = self.state.get()
        if held:
            row = {c: [None] for c in self.columns} | {self.source: [key[0]], "chunk": [chunk], "closed": [True]}
            self.state.update((int(chunk) + 1, 0, -1, -1))
            yield pd.DataFrame(row)

    def close(self) -> None:
        pass


def chunk_stream(source: DataFrame, by: str, ts: str, rows: int = 100, seconds: int = 60, late: str | None = None, timers: str | None = "clock") -> DataFrame:
    """The stream with the columns chunk and closed; needs the RocksDB state store provider.

    timers "event" follow the watermark on ts (late says how far behind it may be); "clock" follow the time of day, for
    queries that run on (Spark goes on scheduling batches for them, so a query that is to end with its input must not
    have them); None closes chunks by their next record alone.
    """
    if timers not in ("event", "clock", None) or (timers == "event") != (late is not None):
        raise ValueError("timers are event (with late), clock or None")
    columns = tuple(f.name for f in source.schema.fields)
    out = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in source.schema.fields) + ", chunk bigint, closed boolean"
    stream = source.withWatermark(ts, late) if late else source
    mode = {"event": "EventTime", "clock": "ProcessingTime", None: "None"}[timers]
    return stream.groupBy(by).transformWithStateInPandas(statefulProcessor=ChunkProcessor(rows, seconds * 1000, by, ts, columns, timers), outputStructType=out, outputMode="append", timeMode=mode)
