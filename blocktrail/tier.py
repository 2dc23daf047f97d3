"""Recency tiers and the block cache."""

from __future__ import annotations

from collections import OrderedDict
from dataclasses import dataclass, field

from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class TierPolicy:
    """Days of age up to which data is hot, then warm; older is cold."""

    hot_days: int = 2
    warm_days: int = 14

    def tier(self, ts: str, now: Column) -> Column:
        age = F.datediff(now, F.col(ts))
        return F.when(age <= self.hot_days, "hot").when(age <= self.warm_days, "warm").otherwise("cold")


@dataclass
class BlockCache:
    """What a reader fetched stays for the next one: a miss reads and keeps, the least recently used goes first."""

    capacity: int = 128
    hits: int = 0
    misses: int = 0
    held: OrderedDict[int, DataFrame] = field(default_factory=OrderedDict)

    def fetch(self, blocks: DataFrame, seq: int) -> DataFrame:
        if seq in self.held:
            self.hits += 1
            self.held.move_to_end(seq)
        else:
            self.misses += 1
            self.held[seq] = blocks.where(F.col("_seq") == seq).persist(StorageLevel.MEMORY_AND_DISK)
            if len(self.held) > self.capacity:
                self.held.popitem(last=False)[1].unpersist()
        return self.held[seq]

    def hit_ratio(self) -> float:
        return self.hits / max(1, self.hits + self.misses)

    def clear(self) -> None:
        for df in self.held.values():
            df.unpersist()
        self.held.clear()


@dataclass
class IndexCache:
    """Index levels from `least` up in memory, for all lookups; lower ones stay on disk. A level of one generation is read
    on its first use and kept; the least recently used goes first."""

    least: int = 1
    capacity: int = 16
    hits: int = 0
    misses: int = 0
    held: OrderedDict[tuple, DataFrame] = field(default_factory=OrderedDict)

    def level(self, index, level: int) -> DataFrame | None:
        """The level's entries; None where the cache leaves it to the disk."""
        if level < self.least:
            return None
        key = (level, index.segments, index.open_segment)
        if key in self.held:
            self.hits += 1
            self.held.move_to_end(key)
        else:
            self.misses += 1
            self.held[key] = index.entries.where(F.col("level") == level).persist(StorageLevel.MEMORY_AND_DISK)
            if len(self.held) > self.capacity:
                self.held.popitem(last=False)[1].unpersist()
        return self.held[key]

    def hit_ratio(self) -> float:
        return self.hits / max(1, self.hits + self.misses)

    def clear(self) -> None:
        for df in self.held.values():
            df.unpersist()
        self.held.clear()
