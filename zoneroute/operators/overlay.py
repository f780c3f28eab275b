"""The baseline for least-outside paths: a graph whose nodes are zones, its edges distances that meet no third zone."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from zoneroute import storage
from zoneroute.operators import local
from zoneroute.operators.hierarchy import Hierarchy, hub_labels, hub_query
from zoneroute.operators.shortest import fixpoint, p2p, state_partitions
from zoneroute.storage import STEPS, Arcs, cut

_MANY = (1 << 31) - 1


def _search(arcs: DataFrame, zones: DataFrame, seeds: DataFrame) -> DataFrame:
    """(src, node, cost, via): total-time distance from each group of seeds (src, node, zone), and which zones the way met.

    via is 0 for none besides the start's own, zone + 1 for exactly one, _MANY for more. Cost and via travel packed in one BIGINT; of
    equally short ways the one with the least via counts.
    """
    z = zones.select(F.col("node").alias("_n"), F.col("zone_id").alias("zv"))
    roads = arcs.select("u", "v", "w").join(z, F.col("v") == F.col("_n"), "left").select("u", "v", "w", "zv")
    side = Arcs(roads)
    parts = state_partitions(side, seeds.select("src").distinct().count())
    start = seeds.select("src", "node", "zone", F.lit(0).cast("long").alias("p"), F.lit(True).alias("fresh")).coalesce(parts)

    def onward(w: Column, zv: Column) -> Column:
        via = F.col("p").bitwiseAND(F.lit(_MANY))
        met = F.when(zv.isNull() | zv.eqNullSafe(F.col("zone")), via).when((via == 0) | (via == zv + 1), zv + 1).otherwise(F.lit(_MANY))
        return (F.shiftleft(F.shiftright("p", 31) + w, 31) + met).alias("p")

    def least_of(both: DataFrame) -> DataFrame:
        least = both.repartition(parts, "src", "node").groupBy("src", "node").agg(F.min("zone").alias("zone"), F.min("p").alias("p"), F.min("old").alias("old"))
        return least.select("src", "node", "zone", "p", (F.col("old").isNull() | (F.col("p") < F.col("old"))).alias("fresh"))

    def step(state: DataFrame, _: int, live: int) -> DataFrame:
        if side.resident:
            own = F.struct("node", "p", F.col("p").alias("old"))
            for _ in range(STEPS):
                state = least_of(side.fanned(state, "node", F.col("fresh"), ["src", "zone"], own, lambda a: F.struct(a["v"].alias("node"), onward(a["w"], a["zv"]), F.lit(None).cast("long").alias("old"))))
            return state
        front = side.beside(state.filter("fresh").select("src", "node", "zone", "p"), live, lambda f, a: f["node"] == a["u"])
        found = front.select("src", F.col("v").alias("node"), "zone", onward(F.col("w"), F.col("zv")))
        both = state.select("src", "node", "zone", "p", F.col("p").alias("old")).unionByName(found.withColumn("old", F.lit(None).cast("long")))
        return least_of(both)

    state, _ = fixpoint(start, step, steps=STEPS if side.resident else 1)
    return state.select("src", "node", F.shiftright("p", 31).alias("cost"), F.col("p").bitwiseAND(F.lit(_MANY)).alias("via"))


def _zone_edges(arcs: DataFrame, zones: DataFrame, seeds: DataFrame, dense: bool = False) -> DataFrame:
    """(src, zv, w): the zones that each group of seeds (src, node, zone) meets first (``dense``: at all), and at what cost."""
    roads = local.Roads.collect(arcs, "w", zones=zones)
    if roads is not None:
        return local.zone_edges(roads, seeds, dense)
    state = _search(arcs, zones, seeds)
    ends = zones.filter("role = 'rim'").select("node", F.col("zone_id").alias("zv"))
    met = state.join(ends, "node")
    if not dense:
        met = met.filter(F.col("via") == F.col("zv") + 1)
    return met.groupBy("src", "zv").agg(F.min("cost").alias("w"))


def build_overlay(arcs: DataFrame, zones: DataFrame, dense: bool = False, only: DataFrame | None = None) -> DataFrame:
    """(zu, zv, w): edges between zones. ``dense``: between all pairs; ``only``: from these zones (column zone_id)."""
    rims = zones.filter("role = 'rim'")
    if only is not None:
        rims = rims.join(only.select("zone_id").distinct(), "zone_id", "left_semi")
    edges = _zone_edges(arcs, zones, rims.select(F.col("zone_id").alias("src"), "node", F.col("zone_id").alias("zone")), dense)
    return edges.filter("src <> zv").select(F.col("src").alias("zu"), "zv", "w")


def overlay_paths(overlay: DataFrame, arcs: DataFrame, zones: DataFrame, queries: DataFrame, direct: str = "folded") -> DataFrame:
    """(qid, x): both ends join the overlay as zones of their own, by one search each; the direct way is an edge too.

    ``direct``: folded takes it from the search that starts at s, separate runs a search of its own.
    """
    ends = queries.select("qid", F.col("s").alias("node"), F.lit(0).alias("far")).unionByName(queries.select("qid", F.col("t").alias("node"), F.lit(1).alias("far")))
    own = zones.select(F.col("node").alias("_n"), F.col("zone_id").alias("own"))
    ends = cut(ends.join(own, F.col("node") == F.col("_n"), "left").select("qid", "node", "far", "own"))
    sources = ends.select(F.col("node").alias("src"), "node", F.col("own").alias("zone")).distinct()
    roads = local.Roads.collect(arcs, "w", zones=zones)
    if roads is not None:
        goals = queries.groupBy(F.col("s").alias("src")).agg(F.collect_set("t").alias("goals"))
        met = local.attachments(roads, sources.join(goals if direct == "folded" else goals.select("src", F.lit(None).cast("array<long>").alias("goals")), "src", "left").select("src", "zone", "goals"))
        reach, direct_costs = met.filter("zv is not null").select("src", "zv", "w"), met.filter("goal is not null").select(F.col("src").alias("s"), F.col("goal").alias("t"), "w")
    else:
        state = cut(_search(arcs, zones, sources))
        rims = zones.filter("role = 'rim'").select("node", F.col("zone_id").alias("zv"))
        reach = state.join(rims, "node").filter(F.col("via") == F.col("zv") + 1).groupBy("src", "zv").agg(F.min("cost").alias("w"))
        direct_costs = state.select(F.col("src").alias("s"), F.col("node").alias("t"), F.col("cost").alias("w"))
    free = ends.filter("own is null").join(reach, F.col("node") == F.col("src")).select("qid", "far", "zv", "w")
    inside = ends.filter("own is not null").select("qid", "far", F.col("own").alias("zv"), F.lit(0).cast("long").alias("w"))
    attach = free.unionByName(inside)
    if direct == "separate":
        straight = p2p(arcs, queries, "w").select("qid", F.col("cost").alias("w"))
    else:
        straight = queries.join(direct_costs, ["s", "t"]).select("qid", "w")
    return _extended_search(overlay, attach, straight, queries)


def _extended_search(overlay: DataFrame, attach: DataFrame, straight: DataFrame, queries: DataFrame) -> DataFrame:
    """(qid, x) on the overlay with the ends' edges (qid, far, zv, w) and the direct ways (qid, w).

    Zones keep their names, s is -1 - 2 qid, t is -2 - 2 qid.
    """
    name = -1 - 2 * F.col("qid") - F.col("far")
    extra = attach.select("qid", F.when(F.col("far") == 0, name).otherwise(F.col("zv")).alias("u"), F.when(F.col("far") == 0, F.col("zv")).otherwise(name).alias("v"), "w")
    straight = straight.select((-1 - 2 * F.col("qid")).alias("u"), (-2 - 2 * F.col("qid")).alias("v"), "w")
    graph = cut(overlay.select(F.col("zu").alias("u"), F.col("zv").alias("v"), "w").unionByName(extra.select("u", "v", "w")).unionByName(straight).groupBy("u", "v").agg(F.min("w").alias("w")))
    renamed = queries.select("qid", (-1 - 2 * F.col("qid")).alias("s"), (-2 - 2 * F.col("qid")).alias("t"))
    return p2p(graph, renamed, "w").select("qid", F.col("cost").alias("x"))


def zone_labels(ch: Hierarchy, zones: DataFrame) -> DataFrame:
    """(zone_id, hub, dist): hub labels of each zone, the least over its rim nodes (undirected networks).

    Of a network within ``storage.LOCAL_ARCS`` whose weights are above zero, labels of ways over a third zone are left out; such ways are
    sums of edges between zones.
    """
    plain = ch.arcs.agg(F.count_if(F.col("mid").isNull()), F.min("w")).first()
    if plain[0] <= storage.LOCAL_ARCS and (plain[1] or 0) > 0:
        found = local.zone_labels(ch.levels, ch.arcs, zones)
        if found is not None:
            return found
    rims = zones.filter("role = 'rim'")
    return hub_labels(ch, rims.select("node")).join(rims.select("node", "zone_id"), "node").groupBy("zone_id", "hub").agg(F.min("dist").alias("dist"))


def overlay_by_hierarchy(labels: DataFrame) -> DataFrame:
    """(zu, zv, w) between all pairs of zones that share a hub; one join of ``zone_labels``. Edges over third zones never harm the answers."""
    a, b = labels.alias("a"), labels.alias("b")
    met = a.join(b, (F.col("a.hub") == F.col("b.hub")) & (F.col("a.zone_id") != F.col("b.zone_id")))
    return met.groupBy(F.col("a.zone_id").alias("zu"), F.col("b.zone_id").alias("zv")).agg(F.min(F.col("a.dist") + F.col("b.dist")).alias("w"))


def overlay_paths_by_hierarchy(ch: Hierarchy, labels: DataFrame, zones: DataFrame, queries: DataFrame) -> DataFrame:
    """(qid, x): as ``overlay_paths``, with both searches and the direct way replaced by joins of hub labels."""
    ends = queries.select("qid", F.explode(F.array(F.struct(F.col("s").alias("node"), F.lit(0).alias("far")), F.struct(F.col("t").alias("node"), F.lit(1).alias("far")))).alias("e")).select("qid", "e.node", "e.far")
    own = cut(hub_labels(ch, ends.select("node")))
    inside = ends.join(zones.select("node", F.col("zone_id").alias("zv")), "node").select("qid", "far", "zv", F.lit(0).cast("long").alias("w"))
    free = ends.join(zones.select("node"), "node", "left_anti").join(own, "node")
    far = labels.select(F.col("zone_id").alias("zv"), "hub", F.col("dist").alias("d2"))
    reach = free.join(far, "hub").groupBy("qid", "far", "zv").agg(F.min(F.col("dist") + F.col("d2")).alias("w"))
    straight = hub_query(own, queries).select("qid", F.col("cost").alias("w"))
    return _extended_search(overlay_by_hierarchy(labels), reach.unionByName(inside), straight, queries)


def changed_zones(before: DataFrame, now: DataFrame, changes: DataFrame) -> DataFrame:
    """(zone_id): zones, old and new, whose nodes or rims a change of preferred edges (u, v) may have touched."""
    ends = changes.select(F.explode(F.array("u", "v")).alias("node")).distinct()
    touched = before.join(ends, "node", "left_semi").select("zone_id").unionByName(now.join(ends, "node", "left_semi").select("zone_id")).distinct()
    old = before.join(touched, "zone_id", "left_semi").select("node")
    return cut(touched.unionByName(now.join(old, "node", "left_semi").select("zone_id")).distinct())


def refresh_overlay(overlay: DataFrame, arcs: DataFrame, zones: DataFrame, changed: DataFrame) -> DataFrame:
    """The overlay after zones changed (column zone_id): they and all zones whose searches could meet them are searched anew.

    A search from a zone that had an edge to a changed zone, or may have one now, is repeated. Edges are not symmetric: a third zone may
    block the way to the nearest nodes of a zone, and not the way back. So the old sources are read from the overlay, and the new ones are
    the zones that a search backwards from some rim node of a changed zone meets first.
    """
    live = zones.select("zone_id").distinct()
    ends = zones.filter("role = 'rim'").join(changed.select("zone_id").distinct(), "zone_id", "left_semi")
    back = arcs.select(F.col("v").alias("u"), F.col("u").alias("v"), "w")
    fresh = _zone_edges(back, zones, ends.select(F.col("node").alias("src"), "node", F.lit(None).cast("long").alias("zone")))
    near = fresh.select(F.col("zv").alias("zone_id")).unionByName(overlay.join(changed.select(F.col("zone_id").alias("zv")), "zv", "left_semi").select(F.col("zu").alias("zone_id")))
    again = cut(near.unionByName(changed.select("zone_id")).distinct().join(live, "zone_id", "left_semi"))
    kept = overlay.join(again.select(F.col("zone_id").alias("zu")), "zu", "left_anti")
    gone = changed.select("zone_id").join(live, "zone_id", "left_anti")
    kept = kept.join(gone.select(F.col("zone_id").alias("zu")), "zu", "left_anti").join(gone.select(F.col("zone_id").alias("zv")), "zv", "left_anti")
    return kept.unionByName(build_overlay(arcs, zones, only=again))
