"""Work that runs at the source or at the ingest side: the same narrow plan, before or after the exchange."""

from __future__ import annotations

import time
from collections.abc import Callable, Mapping

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blocktrail.operators.extract import extract_delimited, extract_json, extract_pattern, parse_lines
from blocktrail.spec import FeedSpec

EXTRACTORS: dict[str, Callable[[DataFrame, FeedSpec], DataFrame]] = {"delimited": extract_delimited, "json": extract_json, "regex": extract_pattern}


def register_extractor(name: str, extractor: Callable[[DataFrame, FeedSpec], DataFrame]) -> None:
    """Plug in a parser of one's own; Arrow or pandas UDFs go in here."""
    EXTRACTORS[name] = extractor


def agent_plan(raw: DataFrame, spec: FeedSpec, placement: str = "source", keep: list[str] | None = None, where: str | None = None, partitions: int = 8, route: str = "source") -> DataFrame:
    """Parse, filter and project raw lines, then send them on by `route`.

    placement "source" works before the exchange, so only kept rows and columns move; "ingest" moves the raw lines and
    works after it, for sources that are overloaded.
    """
    if placement not in ("source", "ingest"):
        raise ValueError(f"unknown placement {placement}")

    def work(df: DataFrame) -> DataFrame:
        out = EXTRACTORS[spec.extractor](parse_lines(df), spec)
        out = out.where(where) if where else out
        return out.select(*(keep or out.columns), *([route] if keep and route in df.columns and route not in keep else []))

    by = [route] if route in raw.columns else []
    return work(raw).repartition(partitions, *by) if placement == "source" else work(raw.repartition(partitions, *by))


_AGG = {"count": lambda c: F.count("*") if c is None else F.count(c), "sum": F.sum, "min": F.min, "max": F.max, "hll": lambda c: F.hll_sketch_agg(c)}
_MERGE = {"count": F.sum, "sum": F.sum, "min": F.min, "max": F.max, "hll": F.hll_union_agg}


def online_agg(df: DataFrame, keys: list[str], aggs: Mapping[str, tuple[str, str | None]]) -> DataFrame:
    """Partial aggregates, small enough to ship instead of rows: name -> (kind, column)."""
    return df.groupBy(*keys).agg(*[_AGG[kind](column).alias(name) for name, (kind, column) in aggs.items()])


def merge_partials(partials: DataFrame, keys: list[str], kinds: Mapping[str, str]) -> DataFrame:
    return partials.groupBy(*keys).agg(*[_MERGE[kind](name).alias(name) for name, kind in kinds.items()])


def retry(work: Callable[[], object], attempts: int = 3, wait: float = 0.0, only: type[Exception] = Exception) -> object:
    """Send again what failed; the work must be idempotent by its own key."""
    for n in range(1, attempts + 1):
        try:
            return work()
        except only:
            if n == attempts:
                raise
            time.sleep(wait * n)
    raise AssertionError("unreachable")
