"""Samples that rerun alike, and theta joins against sides of a checked size."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from blocktrail.functions.hashing import md5_number


def sample_by_key(df: DataFrame, key: str, share: float, seed: int = 0) -> DataFrame:
    """Rows whose key's hash falls under the share: all rows of a key or none, on every run and in every table that has
    the key. A narrow filter; nulls are one key."""
    text = F.concat(F.lit(f"{seed}:"), F.coalesce(F.col(key).cast("string"), F.lit("")))
    return df.where(md5_number(text) < F.lit(int(share * (1 << 60))))


def theta_join(left: DataFrame, small: DataFrame, condition: Column, how: str = "inner", most: int = 10_000) -> DataFrame:
    """Join by any condition against a side of at most `most` rows (configuration, bounds, one generation's policies),
    which is counted first and then broadcast; a larger one is refused, as it needs an equi-join of its own."""
    if small.limit(most + 1).count() > most:
        raise ValueError(f"the small side of a theta join has over {most} rows")
    return left.join(F.broadcast(small), condition, how)
