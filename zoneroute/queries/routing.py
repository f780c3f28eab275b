"""Queries over the stand-in networks: one for each definition, engine, method, baseline and variant."""

from __future__ import annotations

from functools import lru_cache

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from zoneroute import measures, workloads
from zoneroute.operators import bounds, contraction, detour, hierarchy, kernels, network, overlay, paths, shortest, skyline, zones
from zoneroute.queries import sql
from zoneroute.sources import standins
from zoneroute.storage import cut

SEGMENTS = ("AUTOMOBILE", "BUILDING")
QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(name: str, oracle: str | None = None):
    def register(f):
        QUERIES[name] = f
        if oracle:
            ORACLES[name] = oracle
        return f

    return register


@lru_cache(maxsize=64)
def _road(spark: SparkSession, sf_dir: str, coarse: bool = True) -> DataFrame:
    return cut(network.mark_induced(standins.road_small(spark, sf_dir, coarse), standins.table(spark, sf_dir, "customer").filter(F.col("c_mktsegment").isin(*SEGMENTS)).select(F.col("c_custkey").cast("long").alias("node"))))


@lru_cache(maxsize=64)
def _zones(spark: SparkSession, sf_dir: str) -> DataFrame:
    return cut(zones.zones_of(_road(spark, sf_dir)))


def _asked(spark: SparkSession, sf_dir: str, count: int, eps_pm: int = 300) -> DataFrame:
    n = standins.table(spark, sf_dir, "customer").count()
    return workloads.random_queries(spark, n, count, eps_pm=eps_pm).coalesce(2)


@lru_cache(maxsize=64)
def _bounds(spark: SparkSession, sf_dir: str, count: int) -> DataFrame:
    return cut(bounds.joint_bounds(_road(spark, sf_dir), _asked(spark, sf_dir, count).select(F.col("t").alias("node"))))


# --- networks -------------------------------------------------------------------------------------------------------------

_ARCS = "SELECT u, v, w FROM arcs"
query("net_road_small_arcs", sql.full(sql.road(coarse=False), select=_ARCS))(lambda s, d: standins.road_small(s, d))
query("net_road_large_arcs", sql.full(sql.road("orders", "o_orderkey", "o_totalprice", False), select=_ARCS))(lambda s, d: standins.road_large(s, d))
query("net_trade_arcs", """WITH e AS (SELECT o_custkey AS u, l_suppkey + 1000000000 AS v, 1 + abs(datediff('day', CAST(o_orderdate AS DATE), CAST(l_shipdate AS DATE))) AS w FROM lineitem JOIN orders ON l_orderkey = o_orderkey)
SELECT u, v, CAST(min(w) AS BIGINT) AS w FROM (SELECT u, v, w FROM e UNION ALL SELECT v, u, w FROM e) GROUP BY u, v""")(lambda s, d: standins.trade(s, d))
query("net_parts_arcs", """WITH e AS (SELECT l_partkey AS u, l_suppkey + 1000000000 AS v, CAST(floor(l_quantity) + 1 AS BIGINT) AS w FROM lineitem)
SELECT u, v, min(w) AS w FROM (SELECT u, v, w FROM e UNION ALL SELECT v, u, w FROM e) GROUP BY u, v""")(lambda s, d: standins.parts_net(s, d))
_NATIONS = """
flow AS (SELECT least(c_nationkey, s_nationkey) AS u, greatest(c_nationkey, s_nationkey) AS v, CAST(sum(floor(l_quantity)) AS BIGINT) AS q
  FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey WHERE c_nationkey <> s_nationkey GROUP BY 1, 2),
ne AS (SELECT CAST(u AS BIGINT) AS u, CAST(v AS BIGINT) AS v, CAST(1 + 100000 // (1 + q) AS BIGINT) AS w FROM flow),
narcs AS (SELECT e.u, e.v, e.w, a.n_regionkey = b.n_regionkey AS is_pref, CASE WHEN a.n_regionkey = b.n_regionkey THEN CAST(0 AS BIGINT) ELSE e.w END AS x
  FROM (SELECT u, v, w FROM ne UNION ALL SELECT v, u, w FROM ne) e JOIN nation a ON a.n_nationkey = e.u JOIN nation b ON b.n_nationkey = e.v)"""
query("net_nations_arcs", "WITH " + _NATIONS.strip() + " SELECT u, v, w, is_pref, x FROM narcs")(lambda s, d: standins.nations(s, d))
_WALK = """
we AS (SELECT event_id, ts, user_id * 10 + CAST(json_extract_string(props, '$.k') AS BIGINT) % 10 AS node FROM events),
ws AS (SELECT node AS u, lead(node) OVER o AS v, ts, lead(ts) OVER o AS nt FROM we WINDOW o AS (ORDER BY ts, event_id)),
warcs AS (SELECT u, v, CAST(min(epoch(date_trunc('second', nt)) - epoch(date_trunc('second', ts)) + 1) AS BIGINT) AS w FROM ws WHERE v IS NOT NULL AND u <> v GROUP BY u, v)"""
query("net_walk_directed_arcs", "WITH " + _WALK.strip() + " SELECT u, v, w FROM warcs")(lambda s, d: standins.walk_directed(s, d))
query("net_turn_chain_arcs", """WITH c AS (SELECT conv_id * 1000 + turn AS node, role, length(text) AS n FROM conversations),
e AS (SELECT a.node AS u, b.node AS v, coalesce(a.n, 0) % 9 + 1 AS w, a.role = 'assistant' AS p FROM c a JOIN c b ON b.node = a.node + 1)
SELECT u, v, CAST(min(w) AS BIGINT) AS w, bool_and(p) AS is_pref, CAST(CASE WHEN bool_and(p) THEN 0 ELSE min(w) END AS BIGINT) AS x FROM (SELECT u, v, w, p FROM e UNION ALL SELECT v, u, w, p FROM e) GROUP BY u, v""")(lambda s, d: standins.turn_chain(s, d))
query("net_site_links_arcs", r"""WITH p AS (SELECT page_id AS u, lead(page_id) OVER (PARTITION BY regexp_extract(url, '^[a-z]+://([^/]+)', 1) ORDER BY page_id) AS v, length(url) AS w FROM pages),
e AS (SELECT u, v, w FROM p WHERE v IS NOT NULL) SELECT u, v, CAST(min(w) AS BIGINT) AS w FROM (SELECT u, v, w FROM e UNION ALL SELECT v, u, w FROM e) GROUP BY u, v""")(lambda s, d: standins.site_links(s, d))
query("net_knn_arcs")(lambda s, d: standins.knn_net(s, d))
query("net_degree_hist", sql.full(sql.road(coarse=False), select="SELECT degree, count(*) AS nodes FROM (SELECT u, count(*) AS degree FROM arcs GROUP BY u) GROUP BY degree"))(lambda s, d: network.degree_histogram(standins.road_small(s, d)))
query("net_validate", sql.full(sql.road(coarse=False), select="SELECT 'tail' AS kind, u, v FROM arcs WHERE u % 50 = 0 UNION ALL SELECT 'head', u, v FROM arcs WHERE v % 50 = 0"))(
    lambda s, d: network.validate_network(standins.road_nodes(s, d).filter("node % 50 <> 0"), standins.road_small(s, d)))

# --- zones ----------------------------------------------------------------------------------------------------------------

_MARKED = (sql.road(), sql.marked())
query("zone_attr_pref_arcs", sql.full(*_MARKED, select="SELECT u, v, w, is_pref, x FROM marked"))(lambda s, d: _road(s, d))
query("zone_edge_list_arcs", sql.full(sql.road(), select="SELECT u, v, w, (u + v) % 7 = 0 AS is_pref, CASE WHEN (u + v) % 7 = 0 THEN CAST(0 AS BIGINT) ELSE w END AS x FROM arcs"))(
    lambda s, d: network.mark_preferred(standins.road_small(s, d, True), standins.road_small(s, d, True).filter("(u + v) % 7 = 0 and u < v")))
query("zone_visited_nodes", "SELECT node, count(*) AS visits FROM (SELECT user_id * 10 + CAST(json_extract_string(props, '$.k') AS BIGINT) % 10 AS node FROM events) WHERE node IS NOT NULL GROUP BY node HAVING count(*) >= 8")(
    lambda s, d: zones.visited_nodes(standins.table(s, d, "events"), 8))
query("zone_components", sql.full(*_MARKED, sql.zones(), select="SELECT node, zone_id FROM z"))(lambda s, d: _zones(s, d).select("node", "zone_id"))
query("zone_roles", sql.full(*_MARKED, select="SELECT u AS node, CASE WHEN bool_and(is_pref) THEN 'interior' WHEN bool_or(is_pref) THEN 'rim' ELSE 'outside' END AS role FROM marked GROUP BY u"))(lambda s, d: network.node_roles(_road(s, d)))
_CENTRES = """
n AS (SELECT node, node % k AS gx, node // k AS gy FROM pts, side),
top AS (SELECT (max(gx) // 4) + 1 AS wide, (max(gy) // 4) + 1 AS high FROM n),
blk AS (SELECT node, gx, gy, (gy // CAST(ceil((SELECT max(gy) + 1 FROM n) / 4.0) AS BIGINT)) * 4 + gx // CAST(ceil((SELECT max(gx) + 1 FROM n) / 4.0) AS BIGINT) AS block FROM n),
mean AS (SELECT block, count(*) AS c, sum(gx) AS sx, sum(gy) AS sy FROM blk GROUP BY block),
cen AS (SELECT block, node FROM (SELECT blk.block, node, row_number() OVER (PARTITION BY blk.block ORDER BY (gx * c - sx) ** 2 + (gy * c - sy) ** 2, node) AS rn FROM blk JOIN mean USING (block)) WHERE rn = 1),
pick AS (SELECT CAST(block AS BIGINT) AS block, CAST(node AS BIGINT) AS node FROM cen ORDER BY (block * 7919 + 7) % 10007, block LIMIT 5)"""
query("zone_centres_block", sql.full(sql.road(), _CENTRES, select="SELECT CAST(block AS BIGINT) AS block, CAST(node AS BIGINT) AS node FROM cen"))(
    lambda s, d: zones.centres(zones.neighbourhoods(standins.road_nodes(s, d), 16)))
query("zone_ball_nodes", sql.full(sql.road(coarse=False), _CENTRES, sql.keyed("ball", "SELECT node, node, CAST(0 AS BIGINT) FROM pick", "arcs", "a.w", "AND f.cost + a.w <= 150"), select="SELECT src AS centre, node, cost AS dist FROM ball"))(
    lambda s, d: zones.balls(standins.road_small(s, d), zones.pick(zones.centres(zones.neighbourhoods(standins.road_nodes(s, d), 16)), "block", 5, 7), 150))
query("zone_voronoi", sql.full(sql.road(), _CENTRES, sql.keyed("vor", "SELECT CAST(0 AS BIGINT), node, node FROM pick", "arcs", "a.w * 2147483648"), select="SELECT node, cost % 2147483648 AS block, cost // 2147483648 AS dist FROM vor"))(
    lambda s, d: zones.voronoi(standins.road_small(s, d, True), zones.pick(zones.centres(zones.neighbourhoods(standins.road_nodes(s, d), 16)), "block", 5, 7)))
query("zone_strong_components")(lambda s, d: zones.strong_components(cut(standins.walk_directed(s, d))))

# --- shortest paths -------------------------------------------------------------------------------------------------------


def _sources(s: SparkSession) -> DataFrame:
    return s.createDataFrame([(1,), (777,)], "node long")


_SRC = "SELECT CAST(n AS BIGINT), CAST(n AS BIGINT), CAST(0 AS BIGINT) FROM (VALUES (1), (777)) s(n)"
query("sssp_total", sql.full(*_MARKED, sql.keyed("d", _SRC, "marked", "a.w"), select="SELECT src, node, cost FROM d"))(lambda s, d: shortest.sssp(_road(s, d), _sources(s)).select("src", "node", "cost"))
query("sssp_outside", sql.full(*_MARKED, sql.keyed("d", _SRC, "marked", "a.x"), select="SELECT src, node, cost FROM d"))(lambda s, d: shortest.sssp(_road(s, d), _sources(s), "x").select("src", "node", "cost"))
query("sssp_radius", sql.full(*_MARKED, sql.keyed("d", _SRC, "marked", "a.w", "AND f.cost + a.w <= 60"), select="SELECT src, node, cost FROM d"))(lambda s, d: shortest.sssp(_road(s, d), _sources(s), radius=60).select("src", "node", "cost"))
query("sssp_multi_source", sql.full(*_MARKED, sql.keyed("d", "SELECT DISTINCT CAST(0 AS BIGINT), u, CAST(0 AS BIGINT) FROM marked WHERE is_pref", "marked", "a.w"), select="SELECT node, cost FROM d"))(
    lambda s, d: shortest.multi_source(_road(s, d), _road(s, d).filter("is_pref").select(F.lit(0).cast("long").alias("src"), F.col("u").alias("node"), F.lit(0).cast("long").alias("cost"))).select("node", "cost"))
_TRADE_SRC = "SELECT CAST(7 AS BIGINT), CAST(7 AS BIGINT), CAST(0 AS BIGINT)"
query("sssp_trade", ORACLES["net_trade_arcs"].replace("WITH e AS", "WITH RECURSIVE e AS").replace("SELECT u, v, CAST(min(w)", ", tarcs AS (SELECT u, v, CAST(min(w)") + ")," + sql.keyed("d", _TRADE_SRC, "tarcs", "a.w") + " SELECT node, cost FROM d")(
    lambda s, d: shortest.sssp(standins.trade(s, d), s.createDataFrame([(7,)], "node long")).select("node", "cost"))
_TF = "(a.w * 2147483648 + a.x)"
_OF = "(a.x * 2147483648 + a.w)"
query("sssp_tf", sql.full(*_MARKED, sql.keyed("d", _SRC, "marked", _TF), select="SELECT src, node, cost // 2147483648 AS t, cost % 2147483648 AS x FROM d"))(lambda s, d: shortest.lex_sssp(_road(s, d), _sources(s), "TF").drop("pred"))
query("sssp_of", sql.full(*_MARKED, sql.keyed("d", _SRC, "marked", _OF), select="SELECT src, node, cost % 2147483648 AS t, cost // 2147483648 AS x FROM d"))(lambda s, d: shortest.lex_sssp(_road(s, d), _sources(s), "OF").drop("pred"))
_P2P = sql.full(*_MARKED, sql.queries(12), sql.keyed("d", "SELECT DISTINCT t, t, CAST(0 AS BIGINT) FROM q", "marked", "a.w"), select="SELECT qid, cost FROM q JOIN d ON d.src = q.t AND d.node = q.s")
query("sssp_p2p", _P2P)(lambda s, d: shortest.p2p(_road(s, d), _asked(s, d, 12)))
query("sssp_bidirectional", _P2P)(lambda s, d: shortest.bidirectional_p2p(_road(s, d), _asked(s, d, 12)))
query("sssp_bucketed", ORACLES["sssp_radius"].replace("AND f.cost + a.w <= 60", ""))(lambda s, d: shortest.bucketed_sssp(_road(s, d), _sources(s), 12).select("src", "node", "cost"))
query("sssp_directed", "WITH RECURSIVE " + _WALK.strip() + "," + sql.keyed("d", "SELECT min(u), min(u), CAST(0 AS BIGINT) FROM warcs", "warcs", "a.w") + " SELECT node, cost FROM d")(
    lambda s, d: (lambda a: shortest.sssp(a, a.agg(F.min("u").alias("node"))).select("node", "cost"))(cut(standins.walk_directed(s, d))))
query("sssp_recursive_sql", "WITH RECURSIVE " + _NATIONS.strip() + "," + sql.keyed("d", "SELECT CAST(0 AS BIGINT), CAST(0 AS BIGINT), CAST(0 AS BIGINT)", "narcs", "a.w") + " SELECT node, cost FROM d")(
    lambda s, d: shortest.recursive_sql_sssp(cut(standins.nations(s, d)), 0))

# --- least outside --------------------------------------------------------------------------------------------------------

_LOP = sql.full(*_MARKED, sql.queries(12), sql.keyed("d", "SELECT DISTINCT t, t, CAST(0 AS BIGINT) FROM q", "marked", "a.x"), select="SELECT qid, cost AS x FROM q JOIN d ON d.src = q.t AND d.node = q.s")
query("lop_zero_weight", _LOP)(lambda s, d: contraction.zero_weight(_road(s, d), _asked(s, d, 12)))
query("lop_outside_first", sql.full(*_MARKED, sql.queries(12), sql.keyed("d", "SELECT DISTINCT t, t, CAST(0 AS BIGINT) FROM q", "marked", _OF), select="SELECT qid, cost // 2147483648 AS x, cost % 2147483648 AS t FROM q JOIN d ON d.src = q.t AND d.node = q.s"))(
    lambda s, d: contraction.outside_first(_road(s, d), _asked(s, d, 12)))
_CARCS = """
lift AS (SELECT coalesce(a.zone_id, m.u) AS cu, coalesce(b.zone_id, m.v) AS cv, m.x, m.u, m.v FROM marked m LEFT JOIN z a ON a.node = m.u LEFT JOIN z b ON b.node = m.v WHERE NOT m.is_pref),
carcs AS (SELECT cu, cv, CAST(min(x) AS BIGINT) AS w FROM lift WHERE cu <> cv GROUP BY cu, cv)"""
query("lop_contracted_arcs", sql.full(*_MARKED, sql.zones(), _CARCS, select="SELECT cu, cv, w FROM carcs"))(lambda s, d: contraction.contract(_road(s, d), _zones(s, d)).select("cu", "cv", "w"))


@lru_cache(maxsize=16)
def _carcs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return cut(contraction.contract(_road(spark, sf_dir), _zones(spark, sf_dir)))


query("lop_contracted", _LOP)(lambda s, d: contraction.contracted(_carcs(s, d), _zones(s, d), _asked(s, d, 12)))


@query("lop_expanded", _LOP)
def _expanded(s: SparkSession, d: str) -> DataFrame:
    routes = contraction.expand(_carcs(s, d), _road(s, d), _zones(s, d), _asked(s, d, 12))
    return paths.path_label(routes, _road(s, d), "qid").filter("connected").select("qid", "x")


query("lop_overlay", _LOP)(lambda s, d: overlay.overlay_paths(_overlay(s, d), _road(s, d), _zones(s, d), _asked(s, d, 12)))
query("lop_overlay_separate", _LOP)(lambda s, d: overlay.overlay_paths(_overlay(s, d), _road(s, d), _zones(s, d), _asked(s, d, 12), "separate"))


@lru_cache(maxsize=16)
def _overlay(spark: SparkSession, sf_dir: str) -> DataFrame:
    return cut(overlay.build_overlay(_road(spark, sf_dir), _zones(spark, sf_dir)))


@query("lop_overlay_naive", _LOP)
def _naive(s: SparkSession, d: str) -> DataFrame:
    return overlay.overlay_paths(overlay.build_overlay(_road(s, d), _zones(s, d), dense=True), _road(s, d), _zones(s, d), _asked(s, d, 12))


_OVERLAY = ("""
rim AS (SELECT z.node, z.zone_id FROM z JOIN (SELECT u FROM marked GROUP BY u HAVING NOT bool_and(is_pref)) r ON r.u = z.node),
oarcs AS (SELECT m.u, m.v, m.w, z.zone_id AS zv FROM marked m LEFT JOIN z ON z.node = m.v),
o(src, node, p) USING KEY (src, node) AS (
  SELECT zone_id, node, CAST(0 AS BIGINT) FROM rim
  UNION
  SELECT src, v, CAST(min(np) AS BIGINT) FROM (
    SELECT f.src, a.v, (f.p // 2147483648 + a.w) * 2147483648 + CASE WHEN a.zv IS NULL OR a.zv = f.src THEN f.p % 2147483648 WHEN f.p % 2147483648 IN (0, a.zv + 1) THEN a.zv + 1 ELSE 2147483647 END AS np, r.p AS old
    FROM o f JOIN oarcs a ON a.u = f.node LEFT JOIN recurring.o r ON r.src = f.src AND r.node = a.v) WHERE old IS NULL OR np < old GROUP BY src, v)""", "SELECT o.src AS zu, rim.zone_id AS zv, CAST(min(p // 2147483648) AS BIGINT) AS w FROM o JOIN rim ON rim.node = o.node WHERE o.src <> rim.zone_id AND p % 2147483648 = rim.zone_id + 1 GROUP BY 1, 2")
query("lop_overlay_edges", sql.full(*_MARKED, sql.zones(), _OVERLAY[0], select=_OVERLAY[1]))(lambda s, d: _overlay(s, d))


@lru_cache(maxsize=16)
def _hierarchy(spark: SparkSession, sf_dir: str) -> hierarchy.Hierarchy:
    return hierarchy.build_hierarchy(_carcs(spark, sf_dir).select(F.col("cu").alias("u"), F.col("cv").alias("v"), "w"))


@query("lop_contracted_ch", _LOP)
def _contracted_ch(s: SparkSession, d: str) -> DataFrame:
    lifted = cut(contraction.lift_queries(_asked(s, d, 12), _zones(s, d)))
    labels = cut(hierarchy.hub_labels(_hierarchy(s, d), lifted.select(F.explode(F.array("s", "t")).alias("node"))))
    return hierarchy.hub_query(labels, lifted).select("qid", F.col("cost").alias("x"))


@query("lop_overlay_ch", _LOP)
def _overlay_ch(s: SparkSession, d: str) -> DataFrame:
    ch = hierarchy.build_hierarchy(_road(s, d).select("u", "v", "w"))
    labels = cut(overlay.zone_labels(ch, _zones(s, d)))
    return overlay.overlay_paths_by_hierarchy(ch, labels, _zones(s, d), _asked(s, d, 12))


@query("sssp_hub_labels", _P2P)
def _hub_labels(s: SparkSession, d: str) -> DataFrame:
    asked = _asked(s, d, 12)
    ch = hierarchy.build_hierarchy(_road(s, d).select("u", "v", "w"))
    return hierarchy.hub_query(cut(hierarchy.hub_labels(ch, asked.select(F.explode(F.array("s", "t")).alias("node")))), asked)


@query("sssp_unpacked", _P2P)
def _unpacked(s: SparkSession, d: str) -> DataFrame:
    """Distances as sums over the original arcs of the routes that hub labels stand for."""
    asked = cut(_asked(s, d, 12))
    ch = hierarchy.build_hierarchy(_road(s, d).select("u", "v", "w"))
    labels = cut(hierarchy.hub_labels(ch, asked.select(F.explode(F.array("s", "t")).alias("node"))))
    routes = hierarchy.hub_routes(ch, labels, asked)
    return routes.join(_road(s, d).select("u", "v", "w"), ["u", "v"]).groupBy("qid").agg(F.sum("w").alias("cost"))


_CHANGED = "SELECT u, v, w, p AS is_pref, CASE WHEN p THEN CAST(0 AS BIGINT) ELSE w END AS x FROM (SELECT u, v, w, CASE WHEN (u + v) % 97 = 0 THEN true WHEN (u + v) % 89 = 0 THEN false ELSE is_pref END AS p FROM marked0)"
query("lop_maintained_arcs", sql.full(sql.road(), sql.marked().replace("marked AS", "marked0 AS"), f"marked AS ({_CHANGED})", sql.zones(), _CARCS, select="SELECT cu, cv, w FROM carcs"))(
    lambda s, d: contraction.apply_zone_changes(_carcs(s, d), _road(s, d), _zones(s, d), _road(s, d).filter("(u + v) % 97 = 0 or (u + v) % 89 = 0").select("u", "v", F.expr("(u + v) % 97 = 0").alias("is_pref")))[2].select("cu", "cv", "w"))


@query("lop_maintained_overlay", sql.full(sql.road(), sql.marked().replace("marked AS", "marked0 AS"), "marked AS (" + _CHANGED.replace("% 97 = 0", "% 397 = 0").replace("% 89 = 0", "% 389 = 0") + ")", sql.zones(), _OVERLAY[0], select=_OVERLAY[1]))
def _maintained_overlay(s: SparkSession, d: str) -> DataFrame:
    changes = _road(s, d).filter("(u + v) % 397 = 0 or (u + v) % 389 = 0").select("u", "v", F.expr("(u + v) % 397 = 0").alias("is_pref"))
    arcs, now, _ = contraction.apply_zone_changes(_carcs(s, d), _road(s, d), _zones(s, d), changes)
    now = cut(now.select("node", "zone_id").join(network.node_roles(arcs), "node").select("node", "zone_id", "role"))
    return overlay.refresh_overlay(_overlay(s, d), arcs, now, overlay.changed_zones(_zones(s, d), now, changes))


query("lop_directed_contracted")(lambda s, d: _directed(s, d))


def _directed(s: SparkSession, d: str) -> DataFrame:
    arcs = standins.walk_directed(s, d)
    marked = cut(network.mark_induced(arcs, zones.visited_nodes(standins.table(s, d, "events"), 9)))
    z = cut(zones.zones_of(marked, directed=True))
    q = s.createDataFrame([(0, 20, 4001), (1, 333, 77)], "qid long, s long, t long")
    return contraction.contracted(contraction.contract(marked, z, directed=True), z, q).withColumn("method", F.lit("contracted")).unionByName(contraction.zero_weight(marked, q).withColumn("method", F.lit("zero weight")))


query("bcp", sql.full(*_MARKED, sql.queries(12), sql.keyed("d", "SELECT DISTINCT t, t, CAST(0 AS BIGINT) FROM q", "marked", "(2 * (a.w - a.x) + 5 * a.x)"), select="SELECT qid, cost FROM q JOIN d ON d.src = q.t AND d.node = q.s"))(
    lambda s, d: contraction.blended(_road(s, d), _asked(s, d, 12), 2, 5))

# --- bounded detour -------------------------------------------------------------------------------------------------------

_BOUNDS = sql.full(*_MARKED, sql.queries(6), sql.keyed("tf", "SELECT DISTINCT t, t, CAST(0 AS BIGINT) FROM q", "marked", _TF), sql.keyed("ofc", "SELECT DISTINCT t, t, CAST(0 AS BIGINT) FROM q", "marked", _OF),
    select="SELECT tf.src AS tgt, tf.node, tf.cost // 2147483648 AS tf_t, tf.cost % 2147483648 AS tf_x, o.cost // 2147483648 AS of_x, o.cost % 2147483648 AS of_t FROM tf JOIN ofc o ON o.src = tf.src AND o.node = tf.node")
query("bdp_bounds", _BOUNDS)(lambda s, d: _bounds(s, d, 6))
query("bdp_bounds_two_sweeps", _BOUNDS)(lambda s, d: bounds.two_sweeps(_road(s, d), _asked(s, d, 6).select(F.col("t").alias("node"))))


_REFS = "SELECT CAST(n AS BIGINT), CAST(n AS BIGINT), CAST(0 AS BIGINT) FROM (VALUES (3), (700), (1400)) r(n) WHERE n IN (SELECT u FROM marked)"


@query("bdp_bounds_landmarks", sql.full(*_MARKED, sql.queries(6), sql.keyed("dt", _REFS, "marked", "a.w"), sql.keyed("dx", _REFS, "marked", "a.x"), """
mark AS (SELECT dt.src, dt.node, dt.cost AS t, dx.cost AS x FROM dt JOIN dx ON dx.src = dt.src AND dx.node = dt.node)""",
    select="SELECT g.node AS tgt, a.node, CAST(max(abs(a.t - g.t)) AS BIGINT) AS lb_t, CAST(max(abs(a.x - g.x)) AS BIGINT) AS lb_x FROM mark a JOIN mark g ON g.src = a.src WHERE g.node IN (SELECT t FROM q) GROUP BY g.node, a.node"))
def _landmarks(s: SparkSession, d: str) -> DataFrame:
    refs = s.createDataFrame([(3,), (700,), (1400,)], "node long").join(_road(s, d).select(F.col("u").alias("node")).distinct(), "node")
    return bounds.landmark_bounds(bounds.landmark_tables(_road(s, d), refs), _asked(s, d, 6).select(F.col("t").alias("node")))


def _answers(eps: str, count: int = 6) -> str:
    return sql.full(*_MARKED, sql.queries(count), sql.detour(eps), select="SELECT qid, t, x, dist FROM ans")


def _pm(eps: int) -> str:
    return f"CAST(((1000 + {eps}) * b.cost) // 1000 AS BIGINT)"


def _search(eps: int):
    def run(s: SparkSession, d: str) -> DataFrame:
        return detour.bound_tightening_search(_road(s, d), _asked(s, d, 6, eps)).answers.filter("found").select("qid", "t", "x", "dist")

    return run


for _eps in (100, 300, 500):
    query(f"bdp_search_eps{_eps // 10}", _answers(_pm(_eps)))(_search(_eps))


def _kernel(method: str, eps: int, count: int = 6):
    def run(s: SparkSession, d: str) -> DataFrame:
        return kernels.run_queries(kernels.Network.collect(_road(s, d)), _asked(s, d, count, eps), method).filter("found").select("qid", "t", "x", "dist")

    return run


for _eps in (100, 200, 300, 400, 500):
    query(f"bdp_query_parallel_eps{_eps // 10}", _answers(_pm(_eps)))(_kernel("btls", _eps))
query("bdp_query_parallel_skyline", _answers(_pm(300)))(_kernel("pls", 300))
query("bdp_query_parallel_lop", _LOP)(lambda s, d: kernels.run_queries(kernels.Network.collect(_road(s, d)), _asked(s, d, 12), "lop").filter("found").select("qid", "x"))
query("bdp_search_plain", _answers(_pm(200)))(lambda s, d: detour.bound_tightening_search(_road(s, d), _asked(s, d, 6, 200), settle=False).answers.filter("found").select("qid", "t", "x", "dist"))
query("bdp_absolute_slack", _answers("b.cost + 25"))(lambda s, d: detour.bound_tightening_search(_road(s, d), _asked(s, d, 6).withColumn("slack", F.lit(25).cast("long")), mode="absolute").answers.filter("found").select("qid", "t", "x", "dist"))
query("bdp_no_detour", sql.full(*_MARKED, sql.queries(6), sql.keyed("d", "SELECT DISTINCT t, t, CAST(0 AS BIGINT) FROM q", "marked", _TF), select="SELECT qid, cost // 2147483648 AS t, cost % 2147483648 AS x FROM q JOIN d ON d.src = q.t AND d.node = q.s"))(
    lambda s, d: detour.extremes(_asked(s, d, 6), _bounds(s, d, 6)).select("qid", F.col("tf_t").alias("t"), F.col("tf_x").alias("x")))
query("bdp_any_detour", sql.full(*_MARKED, sql.queries(6), sql.keyed("d", "SELECT DISTINCT t, t, CAST(0 AS BIGINT) FROM q", "marked", _OF), select="SELECT qid, cost % 2147483648 AS t, cost // 2147483648 AS x FROM q JOIN d ON d.src = q.t AND d.node = q.s"))(
    lambda s, d: detour.extremes(_asked(s, d, 6), _bounds(s, d, 6)).select("qid", F.col("of_t").alias("t"), F.col("of_x").alias("x")))


@lru_cache(maxsize=16)
def _skyline(spark: SparkSession, sf_dir: str) -> DataFrame:
    return cut(detour.pareto_routes(_road(spark, sf_dir), _asked(spark, sf_dir, 6)).answers)


query("bdp_skyline", sql.full(*_MARKED, sql.queries(6), sql.keyed("ofc", "SELECT DISTINCT t, t, CAST(0 AS BIGINT) FROM q", "marked", _OF), sql.detour("(SELECT o.cost % 2147483648 FROM ofc o WHERE o.src = q.t AND o.node = q.s)"), """
pts2 AS (SELECT lab.qid, lab.t, lab.x FROM lab JOIN lim ON lim.qid = lab.qid AND lim.t = lab.node)""", select="SELECT qid, t, x FROM pts2 a WHERE NOT EXISTS (SELECT 1 FROM pts2 b WHERE b.qid = a.qid AND b.t <= a.t AND b.x <= a.x AND (b.t < a.t OR b.x < a.x))"))(lambda s, d: _skyline(s, d))
query("bdp_from_skyline", _answers(_pm(300)).replace("SELECT qid, t, x, dist FROM ans", "SELECT qid, t, x FROM ans"))(
    lambda s, d: detour.from_skyline(_skyline(s, d), detour.skyline_limits(_skyline(s, d), _asked(s, d, 6))))


@query("bdp_ablation", _answers(_pm(100), 3).replace("SELECT qid, t, x, dist FROM ans", "SELECT rules, qid, t, x FROM ans, (VALUES ('dom,time'), ('bound,dom,time'), ('bound,close,dom,time')) v(rules)"))
def _ablation(s: SparkSession, d: str) -> DataFrame:
    out = None
    for rules in ({"time", "dom"}, {"time", "dom", "bound"}, {"time", "dom", "bound", "close"}):
        found = detour.bound_tightening_search(_road(s, d), _asked(s, d, 3, 100), rules=frozenset(rules)).answers.filter("found").select(F.lit(",".join(sorted(rules))).alias("rules"), "qid", "t", "x")
        out = found if out is None else out.unionByName(found)
    return out


@query("bdp_criteria", sql.full(*_MARKED, sql.queries(6), sql.detour(_pm(300)), sql.keyed("tf", "SELECT DISTINCT t, t, CAST(0 AS BIGINT) FROM q", "marked", _TF), sql.keyed("ofc", "SELECT DISTINCT t, t, CAST(0 AS BIGINT) FROM q", "marked", _OF), select="""
SELECT qid, 'bounded' AS criterion, t, x FROM ans UNION ALL SELECT qid, 'shortest', cost // 2147483648, cost % 2147483648 FROM q JOIN tf ON tf.src = q.t AND tf.node = q.s
UNION ALL SELECT qid, 'least outside', cost % 2147483648, cost // 2147483648 FROM q JOIN ofc ON ofc.src = q.t AND ofc.node = q.s"""))
def _criteria(s: SparkSession, d: str) -> DataFrame:
    ends = cut(detour.extremes_between(_road(s, d), _asked(s, d, 6)))
    found = detour.bound_tightening_search(_road(s, d), _asked(s, d, 6)).answers.filter("found").select("qid", F.lit("bounded").alias("criterion"), "t", "x")
    return found.unionByName(ends.select("qid", F.lit("shortest").alias("criterion"), F.col("tf_t").alias("t"), F.col("tf_x").alias("x"))).unionByName(ends.select("qid", F.lit("least outside").alias("criterion"), F.col("of_t").alias("t"), F.col("of_x").alias("x")))


# --- worked example -------------------------------------------------------------------------------------------------------


def _golden_query(s: SparkSession, eps_pm: int = 300) -> DataFrame:
    return s.createDataFrame([(0, 11, 12, eps_pm)], "qid long, s long, t long, eps_pm int")


query("golden_routes", "WITH RECURSIVE " + sql.golden_routes().strip() + " SELECT route, t, x FROM done")(lambda s, d: detour.enumerate_paths(standins.golden(s), _golden_query(s)).select(F.col("pid").alias("route"), "t", "x"))
query("golden_skyline", "WITH RECURSIVE " + sql.golden_routes().strip() + " SELECT DISTINCT t, x FROM done a WHERE NOT EXISTS (SELECT 1 FROM done b WHERE b.t <= a.t AND b.x <= a.x AND (b.t < a.t OR b.x < a.x))")(
    lambda s, d: skyline.skyline(detour.enumerate_paths(standins.golden(s), _golden_query(s)).select("qid", "t", "x").distinct(), "qid").select("t", "x"))
query("golden_plane", "WITH RECURSIVE " + sql.golden_routes().strip() + """ SELECT route, t, x, NOT EXISTS (SELECT 1 FROM done b WHERE b.t <= a.t AND b.x <= a.x AND (b.t < a.t OR b.x < a.x)) AS in_skyline, t * 1000 <= 1300 * (SELECT min(t) FROM done) AS qualifies FROM done a""")(
    lambda s, d: (lambda r: paths.path_plane(r.select("qid", "pid", "path"), standins.golden(s), 300).select(F.col("pid").alias("route"), "t", "x", "in_skyline", "qualifies"))(cut(detour.enumerate_paths(standins.golden(s), _golden_query(s)))))


@query("golden_skyline_variants", "WITH RECURSIVE " + sql.golden_routes().strip() + " SELECT DISTINCT variant, t, x FROM done a, (VALUES ('both rules'), ('no rule 1'), ('no rule 2'), ('landmark bounds'), ('no bounds')) v(variant) WHERE NOT EXISTS (SELECT 1 FROM done b WHERE b.t <= a.t AND b.x <= a.x AND (b.t < a.t OR b.x < a.x))")
def _skyline_variants(s: SparkSession, d: str) -> DataFrame:
    arcs, asked, out = standins.golden(s), _golden_query(s), None
    marks = bounds.landmark_tables(arcs, s.createDataFrame([(1,), (12,)], "node long"))
    for name, options in (("both rules", {}), ("no rule 1", {"rule1": False}), ("no rule 2", {"rule2": False}), ("landmark bounds", {"bounds": "landmark", "landmarks": marks}), ("no bounds", {"bounds": "none"})):
        found = detour.pareto_routes(arcs, asked, **options).answers.select(F.lit(name).alias("variant"), "t", "x").distinct()
        out = found if out is None else out.unionByName(found)
    return out


query("golden_lop", "WITH RECURSIVE " + sql.golden_routes().strip() + " SELECT min(x) AS x FROM done")(lambda s, d: contraction.zero_weight(standins.golden(s), _golden_query(s)).select("x"))
query("golden_bdp", "WITH RECURSIVE " + sql.golden_routes().strip() + ", fit AS (SELECT * FROM done WHERE t * 1000 <= 1300 * (SELECT min(t) FROM done)) SELECT min(t) AS t, x FROM fit WHERE x = (SELECT min(x) FROM fit) GROUP BY x")(
    lambda s, d: detour.bound_tightening_search(standins.golden(s), _golden_query(s)).answers.select("t", "x"))

# --- measures and experiments ---------------------------------------------------------------------------------------------

query("measure_quality", _answers(_pm(300)).replace("SELECT qid, t, x, dist FROM ans", "SELECT count(*) AS answered, CAST(floor(sum(t) * 1000 / sum(dist)) AS BIGINT) AS stretch_pm, CAST(floor(sum(x) * 1000 / sum(t)) AS BIGINT) AS outside_pm FROM ans"))(
    lambda s, d: measures.quality(_kernel("btls", 300)(s, d)))
query("measure_error", _answers(_pm(300)).replace("SELECT qid, t, x, dist FROM ans", "SELECT count(*) AS compared, count(*) FILTER (WHERE a.x <> (SELECT min(lab.x) FROM lab JOIN lim ON lim.qid = lab.qid AND lim.t = lab.node WHERE lab.qid = a.qid)) AS wrong FROM ans a"))(
    lambda s, d: measures.error(_kernel("pls", 300)(s, d), _kernel("btls", 300)(s, d)))
query("measure_sizes")(lambda s, d: measures.network_sizes(_road(s, d), _carcs(s, d), _overlay(s, d)))


_LOP_METHODS = sql.full(*_MARKED, sql.queries(12), sql.keyed("d", "SELECT DISTINCT t, t, CAST(0 AS BIGINT) FROM q", "marked", "a.x"),
    select="SELECT method, count(*) AS answered, CAST(sum(cost) AS BIGINT) AS sum_x FROM q JOIN d ON d.src = q.t AND d.node = q.s, (VALUES ('contraction'), ('contraction with hierarchy'), ('overlay'), ('overlay with hierarchy')) m(method) GROUP BY method")


def _lop_methods(s: SparkSession, d: str) -> DataFrame:
    """The four methods of the least-outside experiments on one setting; their seconds are in the bench."""
    from zoneroute import experiments

    return experiments.least_outside_methods(_road(s, d), _asked(s, d, 12)).select("method", "answered", "sum_x")


def _sweep(settings: list[tuple[int, int, int]], what: str):
    from zoneroute import experiments

    return lambda s, d: experiments.sweep(s, d, settings, 20, what, 64)


def _ball_marked(count: int, radius: int, blocks: int) -> tuple[str, ...]:
    side = round(blocks**0.5)
    centres = _CENTRES.replace("/ 4.0", f"/ {side}.0").replace(") * 4 + gx", f") * {side} + gx").replace("LIMIT 5", f"LIMIT {count}")
    ball = sql.keyed("ball", "SELECT node, node, CAST(0 AS BIGINT) FROM pick", "arcs", "a.w", f"AND f.cost + a.w <= {radius}")
    marked = sql.marked().replace("SELECT CAST(c_custkey AS BIGINT) AS node FROM customer WHERE c_mktsegment IN ('AUTOMOBILE', 'BUILDING')", "SELECT DISTINCT node FROM ball")
    return sql.road(coarse=False), centres, ball, marked


query("zone_ball_arcs", sql.full(*_ball_marked(10, 100, 64), select="SELECT u, v, w, is_pref, x FROM marked"))(
    lambda s, d: zones.ball_network(standins.road_small(s, d), standins.road_nodes(s, d), 10, 100, 64))
query("exp_prep_zones")(_sweep([(z, 150, 300) for z in (2, 10)], "prep"))
query("exp_lop_zones")(_sweep([(z, 150, 300) for z in (2, 10, 50)], "lop"))
query("exp_lop_radius")(_sweep([(10, r, 300) for r in (50, 150, 250)], "lop"))
query("exp_lop_methods", _LOP_METHODS)(lambda s, d: _lop_methods(s, d))
query("exp_bdp_zones")(_sweep([(z, 150, 300) for z in (2, 10, 50)], "bdp"))
query("exp_bdp_radius")(_sweep([(10, r, 300) for r in (50, 150, 250)], "bdp"))
query("exp_bdp_eps")(_sweep([(10, 150, e) for e in (100, 200, 300, 400, 500)], "bdp"))
