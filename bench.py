"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; one JSON line on stdout.

Index builds and stored feeds are timed on their own (build_*); lookups run against what they left. The first lookup by SQL
of a session takes much longer than later ones, so it has a line of its own. --detail adds the
"""

from __future__ import annotations

import json
import os
import sys
import time

from pyspark.sql import functions as F

from blocktrail import measures, tables, workloads
from blocktrail import surface  # noqa: F401
from blocktrail.session import local_session

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
HEADLINE = [
    "point_user_events", "needle_vertex_logs", "needle_multi_attribute", "needle_in_list", "needle_or_columns", "needle_promoted_json", "sql_point_lookup", "hourly_user_report", "daily_service_report", "smart_alert_links",
    "impact_join_orders", "impact_by_nation_rollup", "selectivity_cdf", "job_selectivity_lineitem", "committed_vs_snapshot", "find_feeds_with_user", "erase_resolve_user", "baseline_full_scan", "baseline_partition_scan",
    "baseline_primary_sorted", "baseline_sorted_tree", "asof_last_error", "session_window_users",
]
BUILDS = {"build_events": tables.events_table, "build_orders": tables.orders_table, "build_lineitem": tables.lineitem_table, "build_customer": tables.customer_table, "build_stored_events": tables.stored_events, "build_sorted_tree": tables.orders_tree}


def run(work) -> float:
    start = time.perf_counter()
    work()
    return round(time.perf_counter() - start, 3)


def detail(spark) -> dict:
    out: dict = {}
    table = tables.lineitem_table(spark, SF_DIR)
    out["level_sizes"] = [r.asDict() for r in measures.level_sizes(table.index).orderBy("column", "level").collect()]
    out["selectivity"] = [r.asDict() for r in workloads.QUERIES["selectivity_cdf"](spark, SF_DIR).collect()] + [r.asDict() for r in workloads.QUERIES["job_selectivity_lineitem"](spark, SF_DIR).collect()]
    out["nodes_per_lookup"] = [r.asDict() for r in workloads.QUERIES["node_access_cost"](spark, SF_DIR).collect()]
    feed = tables.stored_events(spark, SF_DIR)
    out["lag_blocks"] = feed.lag()
    from blocktrail.scratch import scratch_path
    from blocktrail.sources.plog import ProgressLog

    out["log"] = {"files": measures.log_rate(ProgressLog(spark, scratch_path(spark, "log")), 2), "four_parts": measures.log_rate(ProgressLog(spark, scratch_path(spark, "log4"), 4), 2), "locked_file": measures.log_rate(ProgressLog(spark, scratch_path(spark, "logl"), backend="locked_file"), 2)}
    raw = tables.read(spark, SF_DIR, "events").select(F.concat_ws(",", "event_id", "user_id", "event_type", "value", "props").alias("value"))
    from blocktrail.agent import agent_plan
    from blocktrail.spec import FeedSpec, Field

    spec = FeedSpec("raw", [Field("event_id", "bigint"), Field("user_id", "bigint"), Field("event_type", "string")])
    out["bytes_moved"] = {p: measures.bytes_moved(agent_plan(raw, spec, p, keep=["event_id", "user_id"], where="event_type = 'error'")) for p in ("source", "ingest")}
    return out


def main() -> None:
    spark = local_session(int(os.environ.get("BENCH_CPUS", "8")), 8, **{"spark.driver.memory": "8g"})
    spark.sparkContext.setLogLevel("ERROR")
    spark.range(1000).selectExpr("sum(id)").collect()  # warm up
    times = {name: run(lambda: make(spark, SF_DIR)) for name, make in BUILDS.items()}
    work = lambda name: workloads.QUERIES[name](spark, SF_DIR).write.format("noop").mode("overwrite").save()
    times["sql_point_lookup_first"] = run(lambda: work("sql_point_lookup"))
    times |= {name: run(lambda: work(name)) for name in HEADLINE}
    report = {"metric": "headline workloads, total", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "sf": SF_DIR.rsplit("sf", 1)[-1]}
    if "--detail" in sys.argv:
        report["detail"] = detail(spark)
    print(json.dumps(report, default=str))


if __name__ == "__main__":
    main()
