"""Relational operators a user needs around the methods, streams and functions: one query each."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from zoneroute.functions import sqlfuncs
from zoneroute.queries import sql
from zoneroute.sources import edge_lists, standins
from zoneroute.sources.standins import table
from zoneroute.storage import cut, shared_dir
from zoneroute.streaming import flows

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(name: str, oracle: str | None = None):
    def register(f):
        QUERIES[name] = f
        if oracle:
            ORACLES[name] = oracle
        return f

    return register


def _sql(name: str, tables: tuple[str, ...], spark_sql: str, oracle: str | None = None) -> None:
    """One statement for both engines."""

    def run(s: SparkSession, d: str) -> DataFrame:
        text = spark_sql
        for t in tables:
            table(s, d, t).createOrReplaceTempView(f"zr_{t}")
            text = text.replace(f"{{{t}}}", f"zr_{t}")
        return s.sql(text)

    plain = oracle or spark_sql
    for t in tables:
        plain = plain.replace(f"{{{t}}}", t)
    query(name, plain)(run)


_sql("rel_scan_pruned", ("lineitem",), "SELECT l_orderkey, l_suppkey FROM {lineitem} WHERE l_quantity > 45 AND l_suppkey BETWEEN 3 AND 40")
_sql("rel_case_in_like", ("customer",), "SELECT c_custkey, CASE WHEN c_mktsegment IN ('BUILDING', 'MACHINERY') THEN 'zone' WHEN c_mktsegment LIKE 'A%' THEN 'rim' ELSE 'outside' END AS kind FROM {customer} WHERE c_mktsegment IS NOT NULL")
_sql("rel_join_inner", ("orders", "customer"), "SELECT c_nationkey, count(*) AS n FROM {orders} JOIN {customer} ON o_custkey = c_custkey GROUP BY c_nationkey")
_sql("rel_join_left", ("customer", "orders"), "SELECT c_custkey, count(o_orderkey) AS n FROM {customer} LEFT JOIN {orders} ON o_custkey = c_custkey GROUP BY c_custkey")
_sql("rel_join_full", ("customer", "supplier"), "SELECT c.k AS c, s.k AS s FROM (SELECT c_custkey AS k FROM {customer}) c FULL OUTER JOIN (SELECT s_suppkey AS k FROM {supplier}) s ON c.k = s.k + 50")
_sql("rel_join_semi", ("customer", "orders"), "SELECT c_custkey FROM {customer} WHERE EXISTS (SELECT 1 FROM {orders} WHERE o_custkey = c_custkey AND o_totalprice > 100000)")
_sql("rel_join_anti", ("customer", "orders"), "SELECT c_custkey FROM {customer} WHERE NOT EXISTS (SELECT 1 FROM {orders} WHERE o_custkey = c_custkey)")
_sql("rel_subquery_scalar", ("orders",), "SELECT o_orderkey FROM {orders} WHERE o_totalprice > (SELECT avg(o_totalprice) * 1.8 FROM {orders})")
_sql("rel_agg_having", ("events",), "SELECT user_id, count(*) AS n, count(DISTINCT event_type) AS kinds, min(event_id) AS first FROM {events} GROUP BY user_id HAVING count(*) >= 8")
_sql("rel_agg_bool", ("lineitem",), "SELECT l_suppkey, bool_and(l_quantity > 1) AS every, bool_or(l_quantity > 49) AS some FROM {lineitem} GROUP BY l_suppkey")
_sql("rel_agg_min_by", ("orders",), "SELECT o_custkey, min_by(o_orderkey, o_orderkey % 97 * 1000000 + o_orderkey) AS least FROM {orders} GROUP BY o_custkey", "SELECT o_custkey, arg_min(o_orderkey, o_orderkey % 97 * 1000000 + o_orderkey) AS least FROM {orders} GROUP BY o_custkey")
_sql("rel_grouping_sets", ("customer",), "SELECT c_mktsegment, c_nationkey, count(*) AS n FROM {customer} GROUP BY GROUPING SETS ((c_mktsegment), (c_nationkey), ())")
_sql("rel_rollup", ("customer",), "SELECT c_mktsegment, c_nationkey, count(*) AS n FROM {customer} GROUP BY ROLLUP (c_mktsegment, c_nationkey)")
_sql("rel_cube", ("customer",), "SELECT c_mktsegment, c_nationkey % 5 AS k, count(*) AS n FROM {customer} GROUP BY CUBE (c_mktsegment, c_nationkey % 5)")
_sql("rel_percentile", ("orders",), "SELECT o_orderstatus, percentile(o_orderkey, 0.5) AS p50, percentile(o_orderkey, 0.95) AS p95 FROM {orders} GROUP BY o_orderstatus", "SELECT o_orderstatus, quantile_cont(o_orderkey, 0.5) AS p50, quantile_cont(o_orderkey, 0.95) AS p95 FROM {orders} GROUP BY o_orderstatus")
_sql("rel_window_rank", ("customer",), "SELECT c_custkey, row_number() OVER o AS rn, rank() OVER p AS rk, dense_rank() OVER p AS dr FROM {customer} WINDOW o AS (PARTITION BY c_nationkey ORDER BY c_custkey), p AS (PARTITION BY c_nationkey ORDER BY c_mktsegment)")
_sql("rel_window_lag", ("events",), "SELECT event_id, lag(event_id) OVER o AS before, lead(event_id, 2) OVER o AS after FROM {events} WINDOW o AS (PARTITION BY user_id ORDER BY ts, event_id)")
_sql("rel_window_running", ("orders",), "SELECT o_orderkey, sum(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS total, min(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderkey ROWS BETWEEN 3 PRECEDING AND 1 PRECEDING) AS least FROM {orders}",
     "SELECT o_orderkey, CAST(sum(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS BIGINT) AS total, min(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderkey ROWS BETWEEN 3 PRECEDING AND 1 PRECEDING) AS least FROM {orders}")
_sql("rel_ntile", ("customer",), "SELECT c_custkey, ntile(4) OVER (PARTITION BY c_nationkey ORDER BY c_custkey) AS q FROM {customer}")
_sql("rel_topk", ("orders",), "SELECT o_orderkey, o_totalprice FROM {orders} ORDER BY o_totalprice DESC, o_orderkey LIMIT 25")
_sql("rel_topk_per_key", ("orders",), "SELECT o_custkey, o_orderkey FROM (SELECT o_custkey, o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS rn FROM {orders}) WHERE rn <= 2")
_sql("rel_union_intersect_except", ("customer", "orders"), "(SELECT c_custkey AS k FROM {customer} INTERSECT SELECT o_custkey FROM {orders}) UNION ALL (SELECT c_custkey FROM {customer} EXCEPT SELECT o_custkey FROM {orders})")
_sql("rel_strings", ("customer",), "SELECT c_custkey, lower(c_mktsegment) AS low, substring(c_mktsegment, 2, 3) AS part, length(c_mktsegment) AS n, lpad(CAST(c_custkey AS STRING), 8, '0') AS padded, concat_ws('-', c_mktsegment, CAST(c_nationkey AS STRING)) AS joined FROM {customer}",
     "SELECT c_custkey, lower(c_mktsegment) AS low, substring(c_mktsegment, 2, 3) AS part, length(c_mktsegment) AS n, lpad(CAST(c_custkey AS VARCHAR), 8, '0') AS padded, concat_ws('-', c_mktsegment, CAST(c_nationkey AS VARCHAR)) AS joined FROM {customer}")
_sql("rel_url_host", ("pages",), r"SELECT page_id, regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS host FROM {pages}")
_sql("rel_dates", ("orders",), "SELECT o_orderkey, datediff(o_orderdate, DATE '1992-01-01') AS days, year(o_orderdate) AS y, CAST(date_trunc('month', o_orderdate) AS DATE) AS m FROM {orders}",
     "SELECT o_orderkey, datediff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS days, year(o_orderdate) AS y, CAST(date_trunc('month', o_orderdate) AS DATE) AS m FROM {orders}")
_sql("rel_math", ("customer",), "SELECT c_custkey, CAST(floor(sqrt(c_custkey)) AS BIGINT) AS r, c_custkey % 7 AS m, greatest(c_custkey, 100) AS g, least(c_custkey, 100) AS l, abs(c_custkey - 500) AS a FROM {customer}")
_sql("rel_json", ("events",), "SELECT event_id, CAST(get_json_object(props, '$.k') AS BIGINT) AS k FROM {events}", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM {events}")
_sql("rel_recursive", ("nation",), "WITH RECURSIVE r(k, n) AS (SELECT n_nationkey, 0 FROM {nation} WHERE n_nationkey = 0 UNION ALL SELECT (k + 7) % 25, n + 1 FROM r WHERE n < 20) SELECT k, n FROM r")


@query("rel_pivot", "SELECT c_nationkey, count(*) FILTER (WHERE c_mktsegment = 'BUILDING') AS building, count(*) FILTER (WHERE c_mktsegment = 'MACHINERY') AS machinery FROM customer GROUP BY c_nationkey")
def _pivot(s: SparkSession, d: str) -> DataFrame:
    wide = table(s, d, "customer").groupBy("c_nationkey").pivot("c_mktsegment", ["BUILDING", "MACHINERY"]).count()
    return wide.select("c_nationkey", F.coalesce("BUILDING", F.lit(0)).alias("building"), F.coalesce("MACHINERY", F.lit(0)).alias("machinery"))


@query("rel_sample_lcg", "SELECT o_orderkey FROM orders WHERE (o_orderkey * 7919 + 3) % 10007 < 500")
def _sample(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "orders").filter("(o_orderkey * 7919 + 3) % 10007 < 500").select("o_orderkey")


@query("rel_range_join", "SELECT a.c_custkey AS centre, b.c_custkey AS node FROM customer a, customer b WHERE abs(a.c_custkey % 40 - b.c_custkey % 40) <= 3 AND abs(a.c_custkey // 40 - b.c_custkey // 40) <= 3")
def _range_join(s: SparkSession, d: str) -> DataFrame:
    """Nodes in a box around centres: both sides meet in grid cells, centres in all nine cells around them."""
    p = table(s, d, "customer").select("c_custkey", F.expr("c_custkey % 40").alias("gx"), F.expr("c_custkey div 40").alias("gy"))
    cells = F.expr("flatten(transform(sequence(-1, 1), i -> transform(sequence(-1, 1), j -> struct(gx div 4 + i AS cx, gy div 4 + j AS cy))))")
    a = p.withColumn("c", F.explode(cells)).select(F.col("c_custkey").alias("centre"), F.col("gx").alias("ax"), F.col("gy").alias("ay"), "c.cx", "c.cy")
    b = p.select(F.col("c_custkey").alias("node"), "gx", "gy", F.expr("gx div 4").alias("cx"), F.expr("gy div 4").alias("cy"))
    return a.join(b, ["cx", "cy"]).filter("abs(ax - gx) <= 3 and abs(ay - gy) <= 3").select("centre", "node")


@query("rel_asof_join", "SELECT e.event_id, s.event_id AS signup FROM (SELECT * FROM events WHERE event_type = 'purchase') e ASOF LEFT JOIN (SELECT user_id, ts, max(event_id) AS event_id FROM events WHERE event_type = 'signup' GROUP BY user_id, ts) s ON e.user_id = s.user_id AND e.ts >= s.ts")
def _asof(s: SparkSession, d: str) -> DataFrame:
    """Each purchase with its user's last signup up to then: a union of both, sorted once per user."""
    e = table(s, d, "events").filter("event_type in ('purchase', 'signup')")
    up_to = Window.partitionBy("user_id").orderBy("ts", F.expr("event_type = 'purchase'"), "event_id").rowsBetween(Window.unboundedPreceding, 0)
    last = F.last(F.when(F.col("event_type") == "signup", F.col("event_id")), ignorenulls=True).over(up_to)
    return e.withColumn("signup", last).filter("event_type = 'purchase'").select("event_id", "signup")


@query("rel_arrays", "SELECT o_custkey, array_to_string(list_sort(list(o_orderkey)), ',') AS orders, len(list(o_orderkey)) AS n, list_sort(list(o_orderkey))[1] AS first FROM orders GROUP BY o_custkey")
def _arrays(s: SparkSession, d: str) -> DataFrame:
    kept = table(s, d, "orders").groupBy("o_custkey").agg(F.sort_array(F.collect_list("o_orderkey")).alias("a"))
    return kept.select("o_custkey", F.array_join(F.transform("a", lambda v: v.cast("string")), ",").alias("orders"), F.size("a").cast("long").alias("n"), F.get("a", F.lit(0)).alias("first"))


@query("rel_maps_structs", "SELECT c_custkey, c_mktsegment AS seg, CAST(2 AS INTEGER) AS n FROM customer")
def _maps(s: SparkSession, d: str) -> DataFrame:
    m = F.map_concat(F.create_map(F.lit("seg"), F.col("c_mktsegment")), F.create_map(F.lit("nation"), F.col("c_nationkey").cast("string")))
    return table(s, d, "customer").select("c_custkey", F.struct(m.alias("m")).alias("r")).select("c_custkey", F.col("r.m")["seg"].alias("seg"), F.size("r.m").alias("n"))


@query("rel_sql_functions", "SELECT count(*) AS pairs FROM (SELECT c_custkey AS k, c_custkey % 13 AS t, c_custkey % 7 AS x FROM customer) a JOIN (SELECT c_custkey AS k, c_custkey % 13 AS t, c_custkey % 7 AS x FROM customer) b ON a.k % 5 = b.k % 5 WHERE a.t <= b.t AND a.x <= b.x AND (a.t < b.t OR a.x < b.x) AND b.t * 1000 <= 1300 * 8")
def _functions(s: SparkSession, d: str) -> DataFrame:
    sqlfuncs.register(s)
    table(s, d, "customer").selectExpr("c_custkey AS k", "c_custkey % 13 AS t", "c_custkey % 7 AS x").createOrReplaceTempView("zr_points")
    return s.sql("SELECT count(*) AS pairs FROM zr_points a JOIN zr_points b ON a.k % 5 = b.k % 5 WHERE dominates(a.t, a.x, b.t, b.x) AND near_shortest(b.t, 8, 300)")


@query("rel_table_function", "SELECT c_custkey AS k, CAST(i AS INTEGER) AS seq, c_custkey + i AS u, c_custkey + i + 1 AS v FROM customer, range(2) r(i)")
def _udtf(s: SparkSession, d: str) -> DataFrame:
    sqlfuncs.register(s)
    table(s, d, "customer").selectExpr("c_custkey AS k", "array(c_custkey, c_custkey + 1, c_custkey + 2) AS path").createOrReplaceTempView("zr_paths")
    return s.sql("SELECT k, seq, u, v FROM zr_paths, LATERAL route_edges(path)")


_SKY = "WITH p AS (SELECT o_custkey AS k, o_orderkey % 101 AS t, (o_orderkey * 7) % 103 AS x FROM orders) SELECT k, count(*) AS n FROM (SELECT DISTINCT k, t, x FROM p) a WHERE NOT EXISTS (SELECT 1 FROM p b WHERE b.k = a.k AND b.t <= a.t AND b.x <= a.x AND (b.t < a.t OR b.x < a.x)) GROUP BY k"


def _sky_points(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "orders").selectExpr("o_custkey AS k", "o_orderkey % 101 AS t", "(o_orderkey * 7) % 103 AS x")


query("rel_skyline_window", _SKY)(lambda s, d: sqlfuncs.native_skyline_sizes(_sky_points(s, d), "k"))
query("rel_skyline_udaf", _SKY)(lambda s, d: sqlfuncs.skyline_sizes(_sky_points(s, d), "k"))


def _round_trip(form: str):
    def run(s: SparkSession, d: str) -> DataFrame:
        import uuid

        path = f"{shared_dir(s).rstrip('/')}/edges-{uuid.uuid4().hex}"
        edges = standins.road_small(s, d, True)
        if form == "text":
            edges.select(F.concat_ws(" ", "u", "v", "w").alias("value")).write.text(path)
        elif form == "profile":
            edge_lists.save_arcs(edges, path, 3)
            return s.read.parquet(path).filter("profile_id = 3").select("u", "v", "w")
        else:
            edges.write.format(form).save(path)
        return edge_lists.read_edges(s, path, form)

    return run


def _register_io() -> None:
    from zoneroute.queries import sql

    oracle = sql.full(sql.road(), select="SELECT u, v, w FROM arcs")
    for form in ("parquet", "csv", "json", "orc", "text", "profile"):
        query(f"io_{form}", oracle)(_round_trip(form))


_register_io()


@query("io_data_source", sql.full(sql.road(coarse=False), select="SELECT u, v, w FROM edges"))
def _source(s: SparkSession, d: str) -> DataFrame:
    """The data source lays out the grid that the customers fill; both ends' balances make the weights, and leave edges out."""
    s.dataSource.register(edge_lists.GridSource)
    points = cut(table(s, d, "customer").select(F.col("c_custkey").cast("long").alias("node"), F.round(F.abs("c_acctbal") * 100).cast("long").alias("amount")))
    side = math.ceil(math.sqrt(points.count()))
    grid = s.read.format("grid_edges").option("side", str(side)).option("parts", str(max(4, s.sparkContext.defaultParallelism))).load().select("u", "v")
    a, b = points.select(F.col("node").alias("u"), F.col("amount").alias("au")), points.select(F.col("node").alias("v"), F.col("amount").alias("av"))
    mixed = grid.join(a, "u").join(b, "v").withColumn("m", F.col("au") + 3 * F.col("av"))
    return mixed.filter("m % 100 >= 20").select("u", "v", F.expr("10 + (m div 100) % 90").cast("long").alias("w"))


_EV = "WITH e AS (SELECT event_id, ts, user_id * 10 + CAST(json_extract_string(props, '$.k') AS BIGINT) % 10 AS node FROM events)"
query("stream_visits_tumbling", _EV + " SELECT CAST(epoch(date_trunc('day', ts)) AS BIGINT) AS start, node, count(*) AS visits FROM e GROUP BY 1, 2")(lambda s, d: flows.drained(flows.visits_tumbling(flows.event_stream(s, d)), "complete"))
query("stream_visits_sliding", _EV + " SELECT CAST(epoch(date_trunc('day', ts)) - 86400 * i AS BIGINT) AS start, node, count(*) AS visits FROM e, range(2) r(i) GROUP BY 1, 2")(lambda s, d: flows.drained(flows.visits_sliding(flows.event_stream(s, d)), "complete"))
query("stream_visit_sessions", _EV + """, g AS (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY node ORDER BY ts) < INTERVAL 6 HOURS THEN 0 ELSE 1 END AS fresh FROM e),
h AS (SELECT *, sum(fresh) OVER (PARTITION BY node ORDER BY ts, event_id) AS sess FROM g) SELECT CAST(epoch(date_trunc('second', min(ts))) AS BIGINT) AS start, node, count(*) AS visits FROM h GROUP BY node, sess""")(lambda s, d: flows.drained(flows.visit_sessions(flows.event_stream(s, d)), "complete"))
query("stream_without_replays", _EV + " SELECT DISTINCT event_id, node FROM e")(lambda s, d: flows.drained(flows.without_replays(flows.event_stream(s, d).unionByName(flows.event_stream(s, d)))).select("event_id", "node"))
query("stream_familiarity", _EV + " SELECT node FROM e GROUP BY node HAVING count(*) >= 8")(lambda s, d: flows.drained(flows.familiarity(flows.event_stream(s, d), 8)).select("node"))
query("stream_edge_times", _EV + " SELECT x.node AS a, x.event_id AS ea, y.event_id AS eb FROM e x JOIN e y ON x.node = y.node AND y.ts > x.ts AND y.ts <= x.ts + INTERVAL 1 HOUR")(lambda s, d: flows.drained(flows.edge_times(flows.event_stream(s, d), flows.event_stream(s, d))))
