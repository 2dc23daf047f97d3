"""Provenance of streams that a table's rows name."""

import datetime as dt

from blocktrail import workloads
from blocktrail.feeds import closure, provenance
from blocktrail.spec import parse_feed
from tests.conftest import SMALL


def test_streams_come_from_the_orders(spark, tmp_path):
    rows = [(dt.datetime(2020, 1, 5), "F"), (dt.datetime(2020, 1, 9), "F"), (dt.datetime(2020, 2, 1), "O"), (None, "P"), (dt.datetime(2021, 2, 1), None)]
    spark.createDataFrame(rows, "o_orderdate timestamp_ntz, o_orderstatus string").write.parquet(str(tmp_path / "orders.parquet"))
    got = {(r.src, r.dst) for r in workloads.QUERIES["provenance_reach"](spark, str(tmp_path)).collect()}
    chains = [["orders", "orders/2020", "orders/2020/01", "orders/2020/01/F", "status/F"], ["orders", "orders/2020", "orders/2020/02", "orders/2020/02/O", "status/O"], ["orders", "orders/2021", "orders/2021/02"]]
    assert got == {(a, b) for c in chains for i, a in enumerate(c) for b in c[i + 1 :]}


def test_whole_table_is_told(spark):
    months = spark.read.parquet(f"{SMALL}/orders.parquet").selectExpr("date_format(o_orderdate, 'yyyy/MM') m").distinct().count()
    got = workloads.QUERIES["provenance_reach"](spark, SMALL)
    assert got.where("src = 'orders' and dst rlike '^orders/[0-9]{4}/[0-9]{2}$'").count() == months


def test_feed_definitions(spark):
    told = [("b", "a", "c"), ("d", "c", ""), ("e", "a", "")]
    specs = [parse_feed(f"FEED {n} READS '{s}' CSV (id bigint)" + (f" WRITES '{k}'" if k else "")) for n, s, k in told]
    assert {(r.src, r.dst) for r in closure(provenance(specs)).collect()} == {("a", "b"), ("b", "c"), ("a", "c"), ("c", "d"), ("b", "d"), ("a", "d"), ("a", "e")}
