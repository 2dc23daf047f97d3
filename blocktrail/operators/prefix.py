"""Ranks and running sums over long ordered lists without one task that sorts a whole list.

Numbers fall into stretches; a stretch is totalled first, totals run over the (few) stretches of a group, and only then
does a window run inside each stretch.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: Consecutive block numbers that one window sorts.
STRETCH = 4096


def running(df: DataFrame, by: list[str], order: list[str], at: str, aggs: dict[str, tuple[str, Column]], stretch: int = STRETCH) -> DataFrame:
    """df with running aggregates, the row itself included: name -> ("sum" | "max", value), per group `by`, in the order
    of the columns `order`, whose first one is `at`, a number. Null values count for nothing; null where there is no other.

    Two passes over df; a window holds the rows of one stretch of `at` in one group, and one window a group holds one row
    per stretch. Group and stretch are one struct, which is never null and holds nulls as equal, so the join to the totals
    keeps the window's partitions: rows move once.
    """
    work = df.withColumn("stretch_", F.struct(*[F.col(c).alias(c) for c in by], F.floor(F.col(at) / stretch).alias("number_")))
    how = {"sum": F.sum, "max": F.max}
    total = work.groupBy("stretch_").agg(*[how[kind](value).alias(n) for n, (kind, value) in aggs.items()])
    before = Window.partitionBy(*[f"stretch_.{c}" for c in by]).orderBy("stretch_.number_").rowsBetween(Window.unboundedPreceding, -1)
    total = total.select("stretch_", *[how[kind](n).over(before).alias(f"{n}_before") for n, (kind, _) in aggs.items()])
    inside = Window.partitionBy("stretch_").orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    out = work.withColumns({n: how[kind](value).over(inside) for n, (kind, value) in aggs.items()})
    joined = out.join(total, "stretch_")
    done = {n: F.coalesce(F.col(n) + F.col(f"{n}_before"), n, f"{n}_before") if kind == "sum" else F.greatest(n, f"{n}_before") for n, (kind, _) in aggs.items()}
    return joined.select(*df.columns, *[v.alias(n) for n, v in done.items()])
