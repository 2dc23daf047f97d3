"""The experiment workloads on the given tables, each with DuckDB SQL where SQL can follow."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from blocktrail import tables as T
from blocktrail.operators.lookup import blocks_of, probes_from, rows_of
from blocktrail.operators.node import shard
from blocktrail.operators.scan import frontier_scan, nodes_accessed
from blocktrail.plans.build import build_index, compact, grow_ladder, level_marks
from blocktrail.plans.policy import SimilarityPolicy
from blocktrail.plans.predicates import And, Eq, In, Or, Residual
from blocktrail.scratch import materialise

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def query(sql: str | None = None) -> Callable[[Query], Query]:
    def keep(f: Query) -> Query:
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return keep


EVENT = ["event_id", "ts", "user_id", "event_type", "value"]
_EVENT = "event_id, ts, user_id, event_type, value"
_K = "CAST(json_extract_string(props, '$.k') AS BIGINT)"
_MD5 = "CAST(concat('0x', substr(md5(CAST({} AS VARCHAR)), 1, 15)) AS BIGINT)"
_LINES = "(SELECT *, (row_number() OVER (ORDER BY l_shipdate, l_orderkey, l_linenumber, l_partkey, l_suppkey, l_extendedprice) - 1) // 100 AS seq FROM lineitem)"

# --- needles -----------------------------------------------------------------------------------------------------------


@query(f"SELECT {_EVENT} FROM events WHERE user_id = 8")
def point_user_events(spark, sf):
    return T.events_table(spark, sf).lookup(Eq("user_id", 8), path="index").select(*EVENT)


@query("SELECT l_orderkey, l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice, l_shipdate FROM lineitem WHERE l_orderkey = 11486 AND l_linenumber = 5")
def needle_vertex_logs(spark, sf):
    return T.lineitem_table(spark, sf).lookup(Eq("vertex", "11486:5")).select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_shipdate")


@query("SELECT conv_id, turn, role, text FROM conversations WHERE conv_id = 0 AND turn = 0")
def needle_conversation_turn(spark, sf):
    return T.conversations_table(spark, sf).lookup(Eq("turn_of", "0:0")).select("conv_id", "turn", "role", "text")


@query(f"SELECT {_EVENT} FROM events WHERE user_id = 8 AND event_type = 'error' AND ts < TIMESTAMP '2024-01-08'")
def needle_multi_attribute(spark, sf):
    wanted = And((Eq("user_id", 8), Eq("event_type", "error"), Residual("ts < timestamp_ntz'2024-01-08 00:00:00'")))
    return T.events_table(spark, sf).lookup(wanted).select(*EVENT)


@query("SELECT * FROM orders WHERE o_custkey IN (8, 9, 10)")
def needle_in_list(spark, sf):
    return T.orders_table(spark, sf).lookup(In("o_custkey", (8, 9, 10))).drop("_seq")


@query(f"SELECT {_EVENT} FROM events WHERE user_id = 8 OR {_K} = 42")
def needle_or_columns(spark, sf):
    return T.events_table(spark, sf).lookup(Or((Eq("user_id", 8), Eq("k", 42))), path="index").select(*EVENT)


@query(f"SELECT {_EVENT} FROM events WHERE {_K} = 42")
def needle_promoted_json(spark, sf):
    return T.events_table(spark, sf).lookup(Eq("k", 42), path="index").select(*EVENT)


@query("SELECT count(*) AS n FROM events WHERE user_id = -1")
def needle_miss(spark, sf):
    return T.events_table(spark, sf).lookup(Eq("user_id", -1), path="index").agg(F.count("*").alias("n"))


@query(f"SELECT {_EVENT} FROM events WHERE user_id = 8")
def sql_point_lookup(spark, sf):
    """The same needle by SQL, through the data source that consults the index while it plans."""
    from blocktrail.sources.datasource import feed_view

    view = feed_view(spark, T.stored_events(spark, sf), "stored_events")
    return spark.sql(f"SELECT {_EVENT} FROM {view} WHERE user_id = 8")


# --- reports, impact analysis, drill-down ------------------------------------------------------------------------------


@query("SELECT date_trunc('hour', ts) AS hour, count(*) AS n, round(sum(value), 4) AS total FROM events WHERE user_id = 8 GROUP BY 1")
def hourly_user_report(spark, sf):
    rows = T.events_table(spark, sf).lookup(Eq("user_id", 8), path="index")
    return rows.groupBy(T.ntz(F.date_trunc("hour", "ts")).alias("hour")).agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total"))


@query("SELECT date_trunc('day', ts)::TIMESTAMP AS day, event_type, count(*) AS n, round(sum(value), 4) AS total, round(avg(value), 10) AS mean FROM events GROUP BY 1, 2")
def daily_service_report(spark, sf):
    day = T.ntz(F.date_trunc("day", "ts")).alias("day")
    return T.read(spark, sf, "events").groupBy(day, "event_type").agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total"), F.round(F.avg("value"), 10).alias("mean"))


@query("""WITH h AS (SELECT date_trunc('hour', ts) AS hour, count(*) FILTER (event_type = 'error') AS errors FROM events GROUP BY 1),
s AS (SELECT avg(errors) AS mean, stddev_samp(errors) AS sd FROM h)
SELECT hour, errors, 'SELECT * FROM events WHERE event_type = ''error'' AND date_trunc(''hour'', ts) = ''' || strftime(hour, '%Y-%m-%d %H:%M:%S') || '''' AS link
FROM h, s WHERE errors > mean + 2 * sd""")
def smart_alert_links(spark, sf):
    """Hours with unusually many errors, each with the query that fetches them."""
    hours = T.read(spark, sf, "events").groupBy(T.ntz(F.date_trunc("hour", "ts")).alias("hour")).agg(F.count_if(F.col("event_type") == "error").alias("errors"))
    limit = hours.agg((F.avg("errors") + 2 * F.stddev_samp("errors")).alias("limit"))  # one row
    link = F.concat(F.lit("SELECT * FROM events WHERE event_type = 'error' AND date_trunc('hour', ts) = '"), F.date_format("hour", "yyyy-MM-dd HH:mm:ss"), F.lit("'"))
    return hours.join(F.broadcast(limit), F.col("errors") > F.col("limit")).select("hour", "errors", link.alias("link"))


@query("""SELECT user_id, count(*) AS n, round(avg(value), 10) AS mean, round(quantile_cont(value, 0.5), 4) AS p50, round(quantile_cont(value, 0.95), 4) AS p95 FROM events GROUP BY 1""")
def user_latency_profile(spark, sf):
    return T.read(spark, sf, "events").groupBy("user_id").agg(F.count("*").alias("n"), F.round(F.avg("value"), 10).alias("mean"), F.round(F.percentile("value", 0.5), 4).alias("p50"), F.round(F.percentile("value", 0.95), 4).alias("p95"))


_WORST = "(SELECT date_trunc('hour', ts) AS hour FROM events WHERE event_type = 'error' GROUP BY 1 ORDER BY count(*) DESC, 1 LIMIT 1)"


def _worst_hour(spark, sf):
    errors = T.events_table(spark, sf).lookup(Eq("event_type", "error"))
    hour = T.ntz(F.date_trunc("hour", "ts")).alias("hour")
    worst = errors.groupBy(hour).agg(F.count("*").alias("n")).orderBy(F.desc("n"), "hour").limit(1)
    return errors.withColumn("hour", T.ntz(F.date_trunc("hour", "ts"))).join(F.broadcast(worst.select("hour")), "hour", "left_semi")


@query(f"""WITH u AS (SELECT DISTINCT user_id FROM events WHERE event_type = 'error' AND date_trunc('hour', ts) = {_WORST})
SELECT n_name, count(DISTINCT o_orderkey) AS n_orders, round(sum(l_extendedprice * (1 - l_discount)), 2) AS revenue
FROM u JOIN customer ON c_custkey = user_id JOIN nation ON n_nationkey = c_nationkey JOIN orders ON o_custkey = c_custkey JOIN lineitem ON l_orderkey = o_orderkey GROUP BY 1""")
def impact_join_orders(spark, sf):
    """From the worst error hour to the orders and revenue behind the users it touched."""
    users = materialise(_worst_hour(spark, sf).select("user_id").distinct(), "users")
    customers = T.read(spark, sf, "customer").join(users, F.col("c_custkey") == F.col("user_id"), "left_semi")
    orders = rows_of(T.orders_table(spark, sf), users, "user_id", "o_custkey")
    lines = T.read(spark, sf, "lineitem").select("l_orderkey", "l_extendedprice", "l_discount")
    whole = customers.join(T.read(spark, sf, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(orders, F.col("o_custkey") == F.col("c_custkey")).join(lines, F.col("l_orderkey") == F.col("o_orderkey"))
    return whole.groupBy("n_name").agg(F.count_distinct("o_orderkey").alias("n_orders"), F.round(F.sum(F.col("l_extendedprice") * (1 - F.col("l_discount"))), 2).alias("revenue"))


@query("""SELECT r_name, n_name, count(*) AS errors FROM events JOIN customer ON c_custkey = user_id JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey
WHERE event_type = 'error' GROUP BY ROLLUP (r_name, n_name)""")
def impact_by_nation_rollup(spark, sf):
    errors = T.read(spark, sf, "events").where("event_type = 'error'").select("user_id")
    places = T.read(spark, sf, "customer").join(T.read(spark, sf, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(T.read(spark, sf, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return errors.join(places, F.col("user_id") == F.col("c_custkey")).rollup("r_name", "n_name").agg(F.count("*").alias("errors"))


@query("""SELECT user_id, errors, rank FROM (SELECT user_id, count(*) AS errors, CAST(row_number() OVER (ORDER BY count(*) DESC, user_id) AS INTEGER) AS rank
FROM events WHERE event_type = 'error' AND ts >= TIMESTAMP '2024-01-10' AND ts < TIMESTAMP '2024-01-11' GROUP BY 1) WHERE rank <= 5""")
def drilldown_top_users(spark, sf):
    day = T.events_table(spark, sf).lookup(And((Eq("event_type", "error"), Residual("ts >= timestamp_ntz'2024-01-10 00:00:00' AND ts < timestamp_ntz'2024-01-11 00:00:00'"))))
    top = day.groupBy("user_id").agg(F.count("*").alias("errors")).orderBy(F.desc("errors"), "user_id").limit(5)
    return top.withColumn("rank", F.row_number().over(Window.orderBy(F.desc("errors"), "user_id")))  # five rows


# --- selectivity -------------------------------------------------------------------------------------------------------


@query("SELECT user_id, count(DISTINCT event_id // 100) AS blocks, (SELECT count(DISTINCT event_id // 100) FROM events) AS all_blocks FROM events GROUP BY 1")
def index_only_selectivity(spark, sf):
    table = T.events_table(spark, sf)
    found = blocks_of(table, table.blocks, "user_id", "user_id").groupBy("key").agg(F.count("*").alias("blocks"))
    return found.select(F.col("key").cast("bigint").alias("user_id"), "blocks", F.lit(table.all_blocks().count()).cast("bigint").alias("all_blocks"))


@query("""WITH b AS (SELECT DISTINCT date_trunc('day', ts)::TIMESTAMP AS day, date_trunc('hour', ts) AS hour FROM events),
u AS (SELECT DISTINCT date_trunc('day', ts)::TIMESTAMP AS day, user_id, date_trunc('hour', ts) AS hour FROM events)
SELECT day, user_id, count(*) AS blocks, any_value(n) AS day_blocks FROM u JOIN (SELECT day, count(*) AS n FROM b GROUP BY 1) USING (day) GROUP BY 1, 2""")
def partition_index_selectivity(spark, sf):
    """Hour blocks of a day that a user's entries name, next to all of the day's."""
    table = T.indexed(spark, sf, "event hours", T.event_hours, ["user_id"])
    day = T.ntz(F.date_trunc("day", F.timestamp_seconds(F.col("seq") * 3600)))
    found = blocks_of(table, table.blocks, "user_id", "user_id").withColumn("day", day)
    whole = table.all_blocks().withColumn("day", day).groupBy("day").agg(F.count("*").alias("day_blocks"))
    return found.groupBy("day", F.col("key").cast("bigint").alias("user_id")).agg(F.count("*").alias("blocks")).join(whole, "day")


@query("""WITH i AS (SELECT count(DISTINCT event_id // 100) / (SELECT count(DISTINCT event_id // 100) FROM events) AS share FROM events GROUP BY user_id),
b AS (SELECT date_trunc('day', ts) AS day, count(DISTINCT date_trunc('hour', ts)) AS n FROM events GROUP BY 1),
p AS (SELECT any_value(u) / any_value(n) AS share FROM (SELECT date_trunc('day', ts) AS day, user_id, count(DISTINCT date_trunc('hour', ts)) AS u FROM events GROUP BY 1, 2) JOIN b USING (day) GROUP BY day, user_id)
SELECT 'index_only' AS class, count(*) AS queries, round(quantile_cont(share, 0.5), 6) AS p50, round(quantile_cont(share, 0.95), 6) AS p95 FROM i
UNION ALL SELECT 'partition_and_index', count(*), round(quantile_cont(share, 0.5), 6), round(quantile_cont(share, 0.95), 6) FROM p""")
def selectivity_cdf(spark, sf):
    one = index_only_selectivity(spark, sf).select(F.lit("index_only").alias("class"), (F.col("blocks") / F.col("all_blocks")).alias("share"))
    two = partition_index_selectivity(spark, sf).select(F.lit("partition_and_index").alias("class"), (F.col("blocks") / F.col("day_blocks")).alias("share"))
    return one.unionByName(two).groupBy("class").agg(F.count("*").alias("queries"), F.round(F.percentile("share", 0.5), 6).alias("p50"), F.round(F.percentile("share", 0.95), 6).alias("p95"))


@query("""WITH s AS (SELECT user_id, count(DISTINCT event_id // 100) AS blocks FROM events GROUP BY 1)
SELECT blocks, count(*) AS users, round(max(c), 6) AS cume FROM (SELECT blocks, cume_dist() OVER (ORDER BY blocks) AS c FROM s) GROUP BY 1""")
def selectivity_cume_dist(spark, sf):
    """The curve behind the percentiles: blocks selected, users, share of users up to there."""
    counted = index_only_selectivity(spark, sf).groupBy("blocks").agg(F.count("*").alias("users"))
    upto = Window.orderBy("blocks")  # one row per distinct block count
    return counted.select("blocks", "users", F.round(F.sum("users").over(upto) / F.sum("users").over(Window.partitionBy()), 6).alias("cume"))


@query(f"""WITH l AS {_LINES}, n AS (SELECT count(DISTINCT seq) AS n FROM l),
o AS (SELECT count(DISTINCT seq) / any_value(n) AS share FROM l, n GROUP BY l_orderkey), v AS (SELECT count(DISTINCT seq) / any_value(n) AS share FROM l, n GROUP BY l_orderkey, l_linenumber)
SELECT 'l_orderkey' AS key_column, count(*) AS queries, round(quantile_cont(share, 0.5), 8) AS p50, round(quantile_cont(share, 0.95), 8) AS p95 FROM o
UNION ALL SELECT 'vertex', count(*), round(quantile_cont(share, 0.5), 8), round(quantile_cont(share, 0.95), 8) FROM v""")
def job_selectivity_lineitem(spark, sf):
    table = T.lineitem_table(spark, sf)
    blocks = table.head + 1
    out = None
    for column in ("l_orderkey", "vertex"):
        share = blocks_of(table, table.blocks, column, column).groupBy("key").agg((F.count("*") / F.lit(blocks)).alias("share"))
        row = share.agg(F.count("*").alias("queries"), F.round(F.percentile("share", 0.5), 8).alias("p50"), F.round(F.percentile("share", 0.95), 8).alias("p95")).select(F.lit(column).alias("key_column"), "*")
        out = row if out is None else out.unionByName(row)
    return out


# --- structure ---------------------------------------------------------------------------------------------------------


@query("SELECT DISTINCT CAST(user_id AS VARCHAR) AS key, event_id // 100 AS seq FROM events")
def leaf_entries_events(spark, sf):
    table = T.events_table(spark, sf)
    return table.index.entries.where("level = 0 AND column = 'user_id'").select("key", F.explode("ptrs").alias("seq"))


@query("SELECT DISTINCT CAST(user_id AS VARCHAR) AS key, CAST(epoch(date_trunc('hour', ts)) AS BIGINT) // 3600 AS seq FROM events")
def leaf_entries_by_hour(spark, sf):
    table = T.indexed(spark, sf, "event hours", T.event_hours, ["user_id"])
    return table.index.entries.where("level = 0").select("key", F.explode("ptrs").alias("seq"))


_SIZES = "count(*) AS blocks, min(n) AS least, max(n) AS most, round(avg(n), 4) AS mean"


@query(f"SELECT {_SIZES} FROM (SELECT event_id // 100, count(*) AS n FROM events GROUP BY 1)")
def chunk_sizes_rows(spark, sf):
    return _chunk_sizes(T.events(spark, sf), "_seq")


@query(f"SELECT {_SIZES} FROM (SELECT date_trunc('hour', ts), count(*) AS n FROM events GROUP BY 1)")
def chunk_sizes_time(spark, sf):
    from blocktrail.operators.chunk import chunk_by_time

    return _chunk_sizes(chunk_by_time(T.read(spark, sf, "events"), "ts", 3600), "_chunk")


def _chunk_sizes(df, chunk):
    return df.groupBy(chunk).agg(F.count("*").alias("n")).agg(F.count("*").alias("blocks"), F.min("n").alias("least"), F.max("n").alias("most"), F.round(F.avg("n"), 4).alias("mean"))


@query(f"""WITH s AS (SELECT user_id % 4 AS source, (row_number() OVER (PARTITION BY user_id % 4 ORDER BY event_id) - 1) // 100 AS chunk FROM events)
SELECT source, count(*) AS chunks, CAST(sum(n) AS BIGINT) AS records FROM (SELECT source, chunk, count(*) AS n FROM s GROUP BY 1, 2) GROUP BY 1""")
def chunks_per_source(spark, sf):
    """Chunks are cut where the records come from: every source numbers its own."""
    from blocktrail.operators.chunk import chunk_by_rows

    cut = chunk_by_rows(T.read(spark, sf, "events").withColumn("source", F.pmod("user_id", F.lit(4))), ["event_id"], 100, per=["source"])
    return cut.groupBy("source", "_seq").agg(F.count("*").alias("n")).groupBy("source").agg(F.count("*").alias("chunks"), F.sum("n").alias("records"))


@query("""SELECT leaf, CAST(user_id AS VARCHAR) AS key, count(*) AS n_ptrs FROM (SELECT DISTINCT event_id // 400 AS leaf, user_id, event_id // 100 AS seq FROM events) GROUP BY 1, 2""")
def fused_leaf_keys(spark, sf):
    index = T.md5_events_index(spark, sf)
    leaves = index.nodes.where("level = 0").select("node_id", F.floor(F.col("seq_lo") / 4).alias("leaf"))
    return index.entries.where("level = 0").join(leaves, "node_id").select("leaf", "key", F.size("ptrs").cast("bigint").alias("n_ptrs"))


@query(f"""WITH e AS (SELECT DISTINCT event_id // 400 AS leaf, user_id, {_MD5.format('user_id')} % 64 AS h1 FROM events),
c AS (SELECT (max(event_id) // 100 + 1 + 3) // 4 AS leaves, (max(event_id) // 100 + 1) // 4 AS sealed FROM events)
SELECT 0 AS level, any_value(leaves) AS nodes, count(*) AS entries, count(DISTINCT user_id) AS keys FROM e, c
UNION ALL SELECT 1, coalesce(any_value(sealed) // 4, 0), count(DISTINCT (leaf // 4, h1)), count(DISTINCT h1) FROM e, c WHERE leaf < sealed // 4 * 4
UNION ALL SELECT 2, coalesce(any_value(sealed) // 16, 0), count(DISTINCT (leaf // 16, h1 % 16)), count(DISTINCT h1 % 16) FROM e, c WHERE leaf < sealed // 16 * 16""")
def stacked_keys_per_level(spark, sf):
    """Entries and distinct keys per level: hashing shrinks the key space on the way up."""
    return _per_level(spark, T.md5_events_index(spark, sf))


def _per_level(spark, index):
    levels = spark.range(index.levels + 1).select(F.col("id").cast("int").alias("level"))
    held = index.entries.groupBy("level").agg(F.count("*").alias("entries"), F.count_distinct("key").alias("keys"))
    counted = index.node_rows.groupBy("level").agg(F.count("*").alias("nodes"))
    zero = F.lit(0).cast("bigint")
    return levels.join(counted, "level", "left").join(held, "level", "left").select("level", *[F.coalesce(c, zero).alias(c) for c in ("nodes", "entries", "keys")])


@query(f"""WITH l AS {_LINES}, e AS (SELECT DISTINCT seq // 4 AS leaf, l_orderkey, {_MD5.format('l_orderkey')} % 1024 AS h1 FROM l),
c AS (SELECT (max(seq) + 1 + 3) // 4 AS leaves, (max(seq) + 1) // 4 AS sealed FROM l)
SELECT 0 AS level, any_value(leaves) AS nodes, count(*) AS entries, count(DISTINCT l_orderkey) AS keys FROM e, c
UNION ALL SELECT 1, coalesce(any_value(sealed) // 4, 0), count(DISTINCT (leaf // 4, h1)), count(DISTINCT h1) FROM e, c WHERE leaf < sealed // 4 * 4
UNION ALL SELECT 2, coalesce(any_value(sealed) // 16, 0), count(DISTINCT (leaf // 16, h1 % 64)), count(DISTINCT h1 % 64) FROM e, c WHERE leaf < sealed // 16 * 16""")
def stacked_keys_lineitem(spark, sf):
    return _per_level(spark, T.md5_lineitem_index(spark, sf))


_FOREST = "c AS (SELECT max(event_id) // 100 + 1 AS n FROM events), f AS (SELECT (n + 3) // 4 AS l0, n // 4 AS s0, n // 16 AS l1, n // 64 AS l2, n FROM c)"


@query(f"WITH {_FOREST} SELECT 0 AS level, l0 - l1 * 4 AS orphans FROM f UNION ALL SELECT 1, l1 - l2 * 4 FROM f UNION ALL SELECT 2, l2 FROM f")
def orphans_per_level(spark, sf):
    index = T.md5_events_index(spark, sf)
    levels = spark.range(index.levels + 1).select(F.col("id").cast("int").alias("level"))
    counted = index.orphans().groupBy("level").agg(F.count("*").alias("orphans"))
    return levels.join(counted, "level", "left").select("level", F.coalesce("orphans", F.lit(0)).cast("bigint").alias("orphans"))


@query(f"""WITH {_FOREST} SELECT 0 AS level, n - 1 AS level_mark FROM f UNION ALL SELECT 1, CASE WHEN l1 > 0 THEN l1 * 16 - 1 END FROM f UNION ALL SELECT 2, CASE WHEN l2 > 0 THEN l2 * 64 - 1 END FROM f""")
def level_marks_events(spark, sf):
    index = T.md5_events_index(spark, sf)
    logged = T.events(spark, sf).select(F.lit(0).alias("zone"), F.col("_seq").alias("seq")).distinct()
    return level_marks(index, logged).select("level", "level_mark")


def _digest_sql(own: str, under: str) -> str:
    return _MD5.format(f"concat(CAST(bit_xor({own}) AS VARCHAR), ':', {under})")


_LEAF_DIGESTS = f"""SELECT leaf AS node, {_digest_sql(_MD5.format("concat(key, '|', ptrs)"), "''")} AS digest
FROM (SELECT leaf, key, string_agg(seq, ',' ORDER BY seq) AS ptrs FROM ({{0}}) GROUP BY 1, 2) GROUP BY 1"""
_ENTRIES = "SELECT DISTINCT event_id // 400 AS leaf, CAST(user_id AS VARCHAR) AS key, event_id // 100 AS seq FROM events"


def _parents_sql(entries: str, children: str, sealed: int) -> str:
    keys = f"SELECT node // 4 AS node, bit_xor({_MD5.format('key')}) AS own FROM (SELECT DISTINCT node // 4 * 4 AS node, key FROM {entries}) GROUP BY 1"
    under = f"SELECT node // 4 AS node, string_agg(digest, ',' ORDER BY node) AS under FROM {children} GROUP BY 1"
    return f"SELECT node, {_MD5.format("concat(own, ':', under)")} AS digest FROM ({keys}) JOIN ({under}) USING (node), c WHERE node < sealed // {sealed}"


@query(f"""WITH c AS (SELECT (max(event_id) // 100 + 1) // 4 AS sealed FROM events), d0 AS ({_LEAF_DIGESTS.format(_ENTRIES)}),
e0 AS (SELECT DISTINCT event_id // 400 AS node, CAST({_MD5.format('user_id')} % 64 AS VARCHAR) AS key FROM events),
d1 AS ({_parents_sql('e0', 'd0', 4)}),
e1 AS (SELECT DISTINCT node // 4 AS node, CAST(CAST(key AS BIGINT) % 16 AS VARCHAR) AS key FROM e0),
d2 AS ({_parents_sql('e1', 'd1', 16)})
SELECT 0 AS level, node * 4 AS seq_lo, digest FROM d0 UNION ALL SELECT 1, node * 16, digest FROM d1 UNION ALL SELECT 2, node * 64, digest FROM d2""")
def node_digests(spark, sf):
    from blocktrail.plans import digest

    return digest.node_digests(T.md5_events_index(spark, sf), "md5").select("level", "seq_lo", "digest")


@query(f"""WITH a AS ({_LEAF_DIGESTS.format(_ENTRIES)}), b AS ({_LEAF_DIGESTS.format(_ENTRIES + " WHERE user_id <> 8")})
SELECT node * 4 AS seq_lo FROM a LEFT JOIN b USING (node) WHERE b.digest IS DISTINCT FROM a.digest""")
def replica_differences(spark, sf):
    """The leaves that a copy of the forest which never saw user 8 has to fetch, found from the top by digests."""
    from blocktrail.plans.digest import differing
    from blocktrail.plans.digest import node_digests as digests

    whole = T.md5_events_index(spark, sf)
    kept = T.events(spark, sf).where("user_id <> 8")
    part = T.once(spark, sf, "md5 events, part", lambda: build_index(kept, {"user_id": F.col("user_id").cast("string")}, whole.ladder, tag="md5-part"))
    return differing(digests(part), digests(whole), whole.levels).select("seq_lo")


@query(f"SELECT {_MD5.format('l_orderkey')} % 4 AS shard, count(*) AS entries, count(DISTINCT l_orderkey) AS keys FROM (SELECT DISTINCT l_orderkey, seq // 4 AS leaf FROM {_LINES}) GROUP BY 1")
def shard_nodes(spark, sf):
    from blocktrail.functions.hashing import LevelHash

    entries = T.lineitem_table(spark, sf).index.entries.where("level = 0 AND column = 'l_orderkey'")
    cut = shard(entries, 4, LevelHash((4,), "md5"))
    return cut.groupBy(F.regexp_extract("node_id", r"#(\d+)$", 1).cast("bigint").alias("shard")).agg(F.count("*").alias("entries"), F.count_distinct("key").alias("keys"))


@query("""WITH k AS (SELECT DISTINCT source AS node, n_chars // 100 AS key FROM documents), n AS (SELECT node, count(*) AS n FROM k GROUP BY 1),
p AS (SELECT a.node AS a, b.node AS b, count(*) AS shared FROM k a JOIN k b ON a.key = b.key AND a.node < b.node GROUP BY 1, 2)
SELECT a, b, round(shared / (x.n + y.n - shared), 6) AS similarity FROM p JOIN n x ON x.node = a JOIN n y ON y.node = b WHERE shared / (x.n + y.n - shared) >= 0.5""")
def similarity_groups(spark, sf):
    entries = T.read(spark, sf, "documents").select(F.col("source").alias("node_id"), F.expr("n_chars div 100").alias("key")).distinct()
    return SimilarityPolicy(0.5).similar(entries).select("a", "b", F.round("similarity", 6).alias("similarity"))


@query(f"SELECT {_MD5.format('o_custkey')} % 4 AS zone, count(*) AS n FROM orders GROUP BY 1")
def zone_counts_hash(spark, sf):
    from blocktrail.operators.chunk import zone_of

    zone = zone_of("hash", 4, F.col("o_custkey"), family="md5").cast("bigint")
    return T.read(spark, sf, "orders").groupBy(zone.alias("zone")).agg(F.count("*").alias("n"))


@query("SELECT CAST(o_orderkey // 100 % 4 AS INTEGER) AS zone, count(*) AS n FROM orders GROUP BY 1")
def zone_counts_rr(spark, sf):
    from blocktrail.operators.chunk import zone_of

    return T.orders(spark, sf).groupBy(zone_of("round_robin", 4, seq=F.col("_seq")).alias("zone")).agg(F.count("*").alias("n"))


_CUTS = "b AS (SELECT quantile_disc({0}, 0.25) AS b1, quantile_disc({0}, 0.5) AS b2, quantile_disc({0}, 0.75) AS b3 FROM {1})"
_ZONE = "CASE WHEN {0} <= b1 THEN 0 WHEN {0} <= b2 THEN 1 WHEN {0} <= b3 THEN 2 ELSE 3 END"


@query(f"WITH {_CUTS.format('o_custkey', 'orders')} SELECT {_ZONE.format('o_custkey')} AS zone, count(*) AS n FROM orders, b GROUP BY 1")
def zone_counts_range(spark, sf):
    """Ranges of customers between exact quartiles."""
    from blocktrail.operators.chunk import range_bounds, zone_of

    orders = T.read(spark, sf, "orders")
    bounds = range_bounds(orders, "o_custkey", 4, exact=True)
    return orders.groupBy(zone_of("range", 4, F.col("o_custkey"), bounds=bounds).alias("zone")).agg(F.count("*").alias("n"))


@query(f"""WITH {_CUTS.format('user_id', 'events')}, e AS (SELECT user_id, event_type, event_id // 100 AS seq, {_ZONE.format('user_id')} AS zone FROM events, b),
z AS (SELECT any_value(zone) AS zone FROM e WHERE user_id = 8), everywhere AS (SELECT count(DISTINCT seq) AS n FROM e WHERE event_type = 'error')
SELECT 'user 8, errors' AS lookup, 1 AS zones, (SELECT count(*) FROM (SELECT DISTINCT seq FROM e WHERE user_id = 8 INTERSECT SELECT DISTINCT seq FROM e, z WHERE event_type = 'error' AND e.zone = z.zone)) AS blocks
UNION ALL SELECT 'errors', 4, n FROM everywhere""")
def zone_routing(spark, sf):
    """A lookup that names the zone key reads the index of that zone alone; any other asks all zones."""
    table = T.zoned_events(spark, sf)
    out = None
    for name, wanted in (("user 8, errors", And((Eq("user_id", 8), Eq("event_type", "error")))), ("errors", Eq("event_type", "error"))):
        zones = table.zones_of(wanted)
        read = len(zones) if zones is not None else table.zoning.zones
        row = table.candidates(wanted).agg(F.count("*").alias("blocks")).select(F.lit(name).alias("lookup"), F.lit(read).alias("zones"), "blocks")
        out = row if out is None else out.unionByName(row)
    return out


@query(f"SELECT DISTINCT user_id, {_MD5.format('user_id')} % 64 AS h1, {_MD5.format('user_id')} % 64 % 16 AS h2 FROM events")
def level_hash_values(spark, sf):
    from blocktrail.functions.hashing import LevelHash

    h = LevelHash((64, 16), "md5")
    users = T.read(spark, sf, "events").select("user_id").distinct()
    key = F.col("user_id").cast("string")
    return users.select("user_id", h.key_at(key, 1).cast("bigint").alias("h1"), h.key_at(key, 2).cast("bigint").alias("h2"))


@query("SELECT n_ptrs, count(*) AS entries FROM (SELECT event_id // 400 AS leaf, user_id, count(DISTINCT event_id // 100) AS n_ptrs FROM events GROUP BY 1, 2) GROUP BY 1")
def pointer_array_sizes(spark, sf):
    return T.md5_events_index(spark, sf).entries.where("level = 0").groupBy(F.size("ptrs").cast("bigint").alias("n_ptrs")).agg(F.count("*").alias("entries"))


@query("SELECT 'both' AS state, count(*) AS pairs FROM (SELECT DISTINCT user_id, event_id // 100 FROM events)")
def index_audit_full_outer(spark, sf):
    """Stored (key, block) pairs against the pairs in the data; anything but 'both' is an error of the index."""
    stored = leaf_entries_events(spark, sf).withColumn("stored", F.lit(True))
    true = T.events(spark, sf).select(F.col("user_id").cast("string").alias("key"), F.col("_seq").alias("seq")).distinct().withColumn("true", F.lit(True))
    state = F.when(F.col("stored") & F.col("true"), "both").when(F.col("stored"), "stored_only").otherwise("data_only")
    return stored.join(true, ["key", "seq"], "full_outer").groupBy(state.alias("state")).agg(F.count("*").alias("pairs"))


# --- consistency, log, faults ------------------------------------------------------------------------------------------

_EIGHTY = "(SELECT CAST(floor((max(event_id) // 100 + 1) * 0.8) AS BIGINT) FROM events)"


@query(f"""SELECT 'committed' AS consistency, count(*) AS n FROM events WHERE user_id = 8
UNION ALL SELECT 'snapshot', count(*) FROM events WHERE user_id = 8 AND event_id // 100 < {_EIGHTY}""")
def committed_vs_snapshot(spark, sf):
    table = T.events_table(spark, sf, upto=0.8)
    out = None
    for mode in ("committed", "snapshot"):
        row = table.lookup(Eq("user_id", 8), mode, path="index").agg(F.count("*").alias("n")).select(F.lit(mode).alias("consistency"), "n")
        out = row if out is None else out.unionByName(row)
    return out


@query(f"SELECT {_EVENT} FROM events WHERE user_id = 8 AND event_id // 100 <= (SELECT max(event_id) // 200 FROM events)")
def snapshot_at_version(spark, sf):
    table = T.events_table(spark, sf)
    version = table.blocks.agg(F.expr("max(event_id) div 200")).first()[0]
    return table.lookup(Eq("user_id", 8), "snapshot", version=version, path="index").select(*EVENT)


@query(f"SELECT event_id // 100 AS seq, count(*) AS n FROM events WHERE event_id // 100 >= {_EIGHTY} GROUP BY 1")
def log_tail_blocks(spark, sf):
    table = T.events_table(spark, sf, upto=0.8)
    return table.blocks.join(table.tail().withColumnRenamed("seq", "_seq"), "_seq").groupBy(F.col("_seq").alias("seq")).agg(F.count("*").alias("n"))


@query("SELECT event_id // 100 AS seq, min(ts) AS first_ts, max(ts) AS last_ts, count(*) AS n FROM events GROUP BY 1")
def log_handles(spark, sf):
    """What the progress log of a stored feed says of every block."""
    handles = T.stored_events(spark, sf).handles()
    return handles.select("seq", F.col("first_at").cast("timestamp_ntz").alias("first_ts"), F.col("last_at").cast("timestamp_ntz").alias("last_ts"), F.col("n_rows").alias("n"))


@query("SELECT event_id // 100 AS hundred, count(*) AS n FROM events WHERE event_id // 100 <> 7 GROUP BY 1")
def committed_view_rows(spark, sf):
    """Reading through the log hides the hundred events whose log entry was never written."""
    return T.faulty_events(spark, sf).read_committed_view().groupBy(F.expr("event_id div 100").alias("hundred")).agg(F.count("*").alias("n"))


@query("SELECT event_id // 100 AS hundred, count(*) AS n FROM events WHERE event_id // 100 = 7 GROUP BY 1")
def invisible_blocks(spark, sf):
    return T.faulty_events(spark, sf).unlogged().groupBy(F.expr("event_id div 100").alias("hundred")).agg(F.count("*").alias("n"))


@query("""WITH r AS (SELECT * FROM events UNION ALL SELECT * FROM events WHERE event_id // 100 % 10 = 0)
SELECT 'none' AS mode, count(*) AS n, count(*) - count(DISTINCT event_id) AS duplicates FROM r UNION ALL SELECT 'exact', count(DISTINCT event_id), 0 FROM r""")
def retry_duplicates(spark, sf):
    """Every tenth hundred events was sent again after its acknowledgement got lost."""
    feed, out = T.resent_events(spark, sf), None
    for mode in ("none", "exact"):
        kept = feed.lookup(Residual("true"), dedup_on=["event_id"] if mode == "exact" else None)
        row = kept.agg(F.count("*").alias("n"), (F.count("*") - F.count_distinct("event_id")).alias("duplicates")).select(F.lit(mode).alias("mode"), "*")
        out = row if out is None else out.unionByName(row)
    return out


@query("""SELECT minute_ts AS at, max(event_id // 100) FILTER (last_ts <= minute_ts) AS seq FROM
(SELECT unnest(generate_series(TIMESTAMP '2024-01-02', TIMESTAMP '2024-01-29', INTERVAL 1 DAY)) AS minute_ts) CROSS JOIN
(SELECT event_id // 100 * 100 AS event_id, max(ts) AS last_ts FROM events GROUP BY 1) GROUP BY 1""")
def version_at_time(spark, sf):
    """Which version stood at each midnight: the newest block that the log says was committed by then."""
    from blocktrail.operators.temporal import last_before

    points = spark.sql("SELECT explode(sequence(timestamp_ntz'2024-01-02 00:00:00', timestamp_ntz'2024-01-29 00:00:00', interval 1 day)) AS at")
    log = T.timed_log(spark, sf).entries().select(F.col("committed_at").cast("timestamp_ntz").alias("committed_at"), "seq")
    return last_before(points, "at", log, "committed_at", "seq")


@query("SELECT CAST(user_id AS VARCHAR) AS key, count(DISTINCT event_id // 100) AS blocks FROM events GROUP BY 1")
def incremental_equals_rebuild(spark, sf):
    """The forest grown in five steps names the same blocks as one built at once."""

    def grown():
        rows = T.events(spark, sf)
        keys = {"user_id": F.col("user_id").cast("string")}
        n = (rows.agg(F.max("_seq")).first()[0] or 0) + 1
        index = build_index(rows.where(F.col("_seq") < n // 5), keys, grow_ladder(4, 2, (64, 16)), tag="grown")
        for i in range(1, 5):
            index = compact(index, rows.where((F.col("_seq") >= n * i // 5) & (F.col("_seq") < n * (i + 1) // 5)), keys)
        return index

    index = T.once(spark, sf, "grown events", grown)
    probes = T.events(spark, sf).select(F.col("user_id").cast("string").alias("key")).distinct().select(F.xxhash64("key").alias("probe_id"), F.lit("user_id").alias("column"), "key")
    return frontier_scan(index, probes).groupBy("key").agg(F.count("*").alias("blocks"))


@query()
def node_access_cost(spark, sf):
    """Nodes touched per lookup under each visiting rule, over all users."""
    from blocktrail.functions.bloom import node_blooms

    index = T.md5_events_index(spark, sf)
    probes = T.read(spark, sf, "events").select(F.col("user_id").cast("string").alias("key")).distinct().select(F.xxhash64("key").alias("probe_id"), F.lit("user_id").alias("column"), "key")
    blooms = T.once(spark, sf, "blooms", lambda: node_blooms(index.entries).cache())
    out = None
    for rule in ("frontier", "leaves", "bloom", "cost"):
        per = nodes_accessed(index, probes, rule, blooms).groupBy("key").agg(F.sum("accessed").alias("n"))
        row = per.agg(F.count("*").alias("lookups"), F.avg("n").alias("mean"), F.max("n").alias("most")).select(F.lit(rule).alias("rule"), "*")
        out = row if out is None else out.unionByName(row)
    return out


@query("SELECT 0 AS lost")
def bloom_skips(spark, sf):
    """True (key, node) pairs that the nodes' Bloom words would exclude: none."""
    from blocktrail.functions.bloom import may_hold, node_blooms

    entries = T.md5_events_index(spark, sf).entries.select("node_id", "key").distinct()
    kept = may_hold(entries, node_blooms(entries))
    return entries.exceptAll(kept).agg(F.count("*").cast("int").alias("lost"))


# --- privacy, streams, provenance --------------------------------------------------------------------------------------

_FORGET = "(3, 8, 14)"


@query("SELECT 'customer' AS feed, count(*) AS n FROM customer WHERE c_custkey = 8 UNION ALL SELECT 'orders', count(*) FROM orders WHERE o_custkey = 8 UNION ALL SELECT 'events', count(*) FROM events WHERE user_id = 8")
def find_feeds_with_user(spark, sf):
    """Which streams hold the user: the approximate global index first, exact counts in the streams it names."""
    from blocktrail.feeds import feeds_containing

    found = feeds_containing(T.feed_index(spark, sf), T.feed_columns(spark, sf), [8])
    return found.select("feed", "n")


@query(f"""SELECT 'customer' AS feed, count(*) AS n, count(DISTINCT c_custkey // 100) AS blocks FROM customer WHERE c_custkey IN {_FORGET}
UNION ALL SELECT 'orders', count(*), count(DISTINCT o_orderkey // 100) FROM orders WHERE o_custkey IN {_FORGET}
UNION ALL SELECT 'events', count(*), count(DISTINCT event_id // 100) FROM events WHERE user_id IN {_FORGET}""")
def erase_resolve_user(spark, sf):
    from blocktrail.erase import resolve

    return resolve(T.feed_index(spark, sf), T.feed_columns(spark, sf), [3, 8, 14])


@query(" UNION ALL ".join(f"SELECT '{t}' AS feed, {k} AS id, {k} // 20 AS seq, e AS email FROM (SELECT {k}, unnest(regexp_extract_all({x}, '{T.EMAIL}')) AS e FROM {t}) GROUP BY ALL" for t, k, x in (("documents", "doc_id", "text"), ("pages", "page_id", "html"))))
def erase_resolve_email(spark, sf):
    """Addresses found by pattern become keys; the index of each stream leads every one of them to its rows."""
    out = None
    for name in ("documents", "pages"):
        table = T.email_table(spark, sf, name)
        asked = table.blocks.select("email").distinct()
        found = rows_of(table, asked, "email", "email").select(F.lit(name).alias("feed"), "id", F.col("_seq").alias("seq"), "email")
        out = found if out is None else out.unionByName(found)
    return out


@query(f"SELECT {_EVENT} FROM events WHERE user_id NOT IN {_FORGET}")
def erase_apply(spark, sf):
    """What is left after three users were erased from a stored feed through its index."""
    return T.erased_events(spark, sf).read_committed_view().select(*EVENT)


@query("SELECT CAST(count(DISTINCT b) AS DOUBLE) / (SELECT count(DISTINCT event_id // 100) FROM events) AS share FROM (SELECT event_id // 100 AS b FROM events WHERE user_id = 8 AND event_type = 'error')")
def data_touched_share(spark, sf):
    """Share of all blocks that hold an answer to the workload's needle."""
    table = T.events_table(spark, sf)
    hit = table.lookup(And((Eq("user_id", 8), Eq("event_type", "error")))).select("_seq").distinct()
    return hit.agg(F.count("*").alias("hit")).join(F.broadcast(table.all_blocks().agg(F.count("*").alias("all")))).select((F.col("hit").cast("double") / F.col("all")).alias("share"))


@query("""WITH RECURSIVE o AS (SELECT DISTINCT strftime(o_orderdate, '%Y') AS year, strftime(o_orderdate, '%Y/%m') AS month, o_orderstatus AS status FROM orders),
e(src, dst) AS (SELECT 'orders', 'orders/' || year FROM o WHERE year IS NOT NULL UNION SELECT 'orders/' || year, 'orders/' || month FROM o WHERE month IS NOT NULL
UNION SELECT 'orders/' || month, 'orders/' || month || '/' || status FROM o WHERE month IS NOT NULL AND status IS NOT NULL
UNION SELECT 'orders/' || month || '/' || status, 'status/' || status FROM o WHERE month IS NOT NULL AND status IS NOT NULL),
r(src, dst) AS (SELECT src, dst FROM e UNION SELECT r.src, e.dst FROM r JOIN e ON r.dst = e.src) SELECT src, dst FROM r""")
def provenance_reach(spark, sf):
    """Every stream that a stream's data reaches: orders are cut into feeds by year, month and status as their rows have them,
    and the feeds of a status write to one stream."""
    from blocktrail.feeds import closure, provenance_edges

    year, month = (F.concat(F.lit("orders/"), F.date_format("o_orderdate", f)) for f in ("yyyy", "yyyy/MM"))
    told = [(year, F.lit("orders"), None), (month, year, None), (F.concat(month, F.lit("/"), "o_orderstatus"), month, F.concat(F.lit("status/"), "o_orderstatus"))]
    feeds = F.explode(F.array(*[F.struct(n.alias("name"), s.alias("source"), (F.lit(None) if k is None else k).cast("string").alias("sink")) for n, s, k in told]))
    return closure(provenance_edges(T.read(spark, sf, "orders").select("o_orderdate", "o_orderstatus").select(feeds.alias("f")).select("f.*")))


# --- baselines ---------------------------------------------------------------------------------------------------------


@query(f"SELECT {_EVENT} FROM events WHERE user_id = 8")
def baseline_full_scan(spark, sf):
    from blocktrail.baselines import full_scan

    return full_scan(T.read(spark, sf, "events"), Eq("user_id", 8)).select(*EVENT)


@query(f"SELECT {_EVENT} FROM events WHERE user_id = 8 AND ts >= TIMESTAMP '2024-01-10' AND ts < TIMESTAMP '2024-01-11'")
def baseline_partition_scan(spark, sf):
    from blocktrail.baselines import partition_scan

    return partition_scan(T.day_partitions(spark, sf), Eq("user_id", 8), Residual("p_day = '2024-01-10'")).select(*EVENT)


@query(f"SELECT {_EVENT} FROM events WHERE user_id = 8")
def baseline_primary_sorted(spark, sf):
    from blocktrail.baselines import primary_sorted_scan

    return primary_sorted_scan(T.primary_sorted(spark, sf), Eq("user_id", 8)).select(*EVENT)


@query("SELECT DISTINCT CAST(o_custkey AS VARCHAR) AS key, o_orderkey // 100 AS seq FROM orders WHERE o_custkey IN (8, 9, 10)")
def baseline_sorted_tree(spark, sf):
    from blocktrail.baselines import sorted_tree_lookup

    probes = spark.createDataFrame([("8",), ("9",), ("10",)], "key string")
    return sorted_tree_lookup(T.orders_tree(spark, sf), probes)


@query("SELECT DISTINCT CAST(o_custkey AS VARCHAR) AS key, o_orderkey // 100 AS seq FROM orders WHERE o_custkey IN (8, 9, 10)")
def baseline_sorted_runs(spark, sf):
    from blocktrail.baselines import compact_runs, sorted_runs

    pairs = T.orders(spark, sf).select(F.col("o_custkey").cast("string").alias("key"), F.col("_seq").alias("seq")).distinct()
    return compact_runs(sorted_runs(pairs, 4)).where(F.col("key").isin("8", "9", "10")).select("key", F.explode("ptrs").alias("seq"))


@query("SELECT count(*) AS entries, count(DISTINCT user_id) AS keys FROM events")
def baseline_tuple_index(spark, sf):
    """The tuple-level design: an entry for every row, not for every key of a block."""
    from blocktrail.baselines import sync_tuple_index

    entries = sync_tuple_index(T.events(spark, sf), ["user_id"], "event_id")
    return entries.agg(F.count("*").alias("entries"), F.count_distinct("key").alias("keys"))


@query("SELECT user_id, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY 1")
def baseline_land_then_aggregate(spark, sf):
    from blocktrail.baselines import land_then_aggregate

    return land_then_aggregate(T.read(spark, sf, "events"), ["user_id"], {"n": F.count("*"), "total": F.round(F.sum("value"), 4)})


@query("SELECT DISTINCT CAST(o_custkey AS VARCHAR) AS key, o_orderkey // 100 AS seq FROM orders WHERE o_custkey IN (8, 9, 10)")
def baseline_learned_map(spark, sf):
    from blocktrail.baselines import learned_lookup

    return learned_lookup(T.orders_learned(spark, sf), spark.createDataFrame([(8,), (9,), (10,)], "key bigint"))
