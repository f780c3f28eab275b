"""Least-outside paths: the zero-weight reference, zone contraction, expansion of contracted routes, maintenance, blended costs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from zoneroute.operators import local
from zoneroute.operators.paths import follow_paths
from zoneroute.operators.shortest import multi_source, p2p
from zoneroute.operators.zones import components
from zoneroute.storage import cut


def zero_weight(arcs: DataFrame, queries: DataFrame) -> DataFrame:
    """(qid, x): preferred edges weigh nothing, an ordinary search on the full network."""
    return p2p(arcs, queries, "x").select("qid", F.col("cost").alias("x"))


def outside_first(arcs: DataFrame, queries: DataFrame) -> DataFrame:
    """(qid, x, t): the shortest of the least-outside paths."""
    packed = arcs.withColumn("_p", F.shiftleft("x", 31) + F.col("w"))
    found = p2p(packed, queries, "_p", packed=True)
    return found.select("qid", F.shiftright("cost", 31).alias("x"), F.col("cost").bitwiseAND(F.lit((1 << 31) - 1)).alias("t"))


def _lifted(df: DataFrame, zones: DataFrame, column: str, alias: str) -> DataFrame:
    """Adds the contracted node of a column: its zone's node, or itself. A zone's node is named by the zone's least node."""
    z = zones.select(F.col("node").alias("_n"), F.col("zone_id").alias("_z"))
    return df.join(z, df[column] == z["_n"], "left").withColumn(alias, F.coalesce("_z", column)).drop("_n", "_z")


def contract(arcs: DataFrame, zones: DataFrame, directed: bool = False) -> DataFrame:
    """carcs (cu, cv, w, rep_u, rep_v): each zone one node, the least outside edge of each pair with its original ends, no loops.

    Undirected zones swallow all preferred edges. Directed zones are strong components: a preferred edge between two of them
    stays, at weight 0.
    """
    kept = arcs.select("u", "v", "x") if directed else arcs.filter("not is_pref").select("u", "v", "x")
    lifted = _lifted(_lifted(kept, zones, "u", "cu"), zones, "v", "cv").filter("cu <> cv")
    return lifted.groupBy("cu", "cv").agg(F.min("x").alias("w"), F.min(F.struct("x", "u", "v")).alias("r")).select("cu", "cv", "w", F.col("r.u").alias("rep_u"), F.col("r.v").alias("rep_v"))


def lift_queries(queries: DataFrame, zones: DataFrame) -> DataFrame:
    lifted = _lifted(_lifted(queries, zones, "s", "cs"), zones, "t", "ct")
    return lifted.select("qid", F.col("cs").alias("s"), F.col("ct").alias("t"))


def contracted(carcs: DataFrame, zones: DataFrame, queries: DataFrame) -> DataFrame:
    """(qid, x): one shortest-path search on the contracted network."""
    return p2p(carcs.select(F.col("cu").alias("u"), F.col("cv").alias("v"), "w"), lift_queries(queries, zones), "w").select("qid", F.col("cost").alias("x"))


def _routes(arcs: DataFrame, pairs: DataFrame) -> DataFrame:
    """(src, goal, path): a shortest route of each connected pair (src, goal)."""
    roads = local.Roads.collect(arcs, "w")
    if roads is not None:
        return local.routes(roads, pairs)
    state = cut(multi_source(arcs, pairs.select("src", F.col("src").alias("node"), F.lit(0).cast("long").alias("cost")).distinct()))
    return follow_paths(state, pairs.join(state.select("src", F.col("node").alias("goal")), ["src", "goal"]))


def expand(carcs: DataFrame, arcs: DataFrame, zones: DataFrame, queries: DataFrame) -> DataFrame:
    """(qid, path): a real route for each query: contracted hops become their original edges, joined inside zones along preferred edges."""
    lifted = cut(lift_queries(queries, zones))
    roads = carcs.select(F.col("cu").alias("u"), F.col("cv").alias("v"), "w")
    found = _routes(roads, lifted.select(F.col("s").alias("src"), F.col("t").alias("goal")).distinct())
    routes = cut(lifted.join(found.select(F.col("src").alias("s"), F.col("goal").alias("t"), "path"), ["s", "t"]).select("qid", "path"))
    hops = routes.select("qid", F.posexplode(F.expr("filter(transform(path, (n, i) -> struct(n AS cu, get(path, i + 1) AS cv)), h -> h.cv IS NOT NULL)")).alias("at", "h")).select("qid", "at", "h.cu", "h.cv")
    real = hops.join(carcs.select("cu", "cv", "rep_u", "rep_v"), ["cu", "cv"]).select("qid", "at", "rep_u", "rep_v")
    # from where each piece inside a zone is entered to where it is left: s .. rep_u(0), rep_v(i) .. rep_u(i+1), .. t
    edges = real.groupBy("qid").agg(F.sort_array(F.collect_list(F.struct("at", "rep_u", "rep_v"))).alias("e"))
    ends = routes.select("qid").join(queries.select("qid", "s", "t"), "qid").join(edges, "qid", "left").withColumn("e", F.coalesce("e", F.array().cast("array<struct<at:int,rep_u:bigint,rep_v:bigint>>")))
    pieces = ends.select("qid", F.posexplode(F.expr("transform(sequence(0, size(e)), i -> struct(CASE WHEN i = 0 THEN s ELSE get(e, i - 1).rep_v END AS a, CASE WHEN i = size(e) THEN t ELSE get(e, i).rep_u END AS b))")).alias("at", "p")).select("qid", "at", "p.a", "p.b")
    pieces = cut(pieces)
    inner = arcs.filter("is_pref").select("u", "v", "w")
    wanted = pieces.filter("a <> b").select(F.col("a").alias("src"), F.col("b").alias("goal")).distinct()
    inside = _routes(inner, wanted) if not wanted.isEmpty() else None
    joined = pieces.join(inside, (F.col("a") == F.col("src")) & (F.col("b") == F.col("goal")), "left") if inside is not None else pieces.withColumn("path", F.lit(None).cast("array<bigint>"))
    each = joined.select("qid", "at", F.coalesce("path", F.array("a")).alias("part"))
    return each.groupBy("qid").agg(F.sort_array(F.collect_list(F.struct("at", "part"))).alias("parts")).select("qid", F.flatten(F.col("parts.part")).alias("path"))


def apply_zone_changes(carcs: DataFrame, arcs: DataFrame, zones: DataFrame, changes: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(arcs, zones, carcs) after preferred edges were added or dropped: changes (u, v, is_pref).

    Only zones that hold or touch an end of a change are taken apart and rebuilt; contracted arcs are recomputed for their nodes alone.
    """
    both = changes.select(F.explode(F.array(F.struct("u", "v", "is_pref"), F.struct(F.col("v").alias("u"), F.col("u").alias("v"), "is_pref"))).alias("e")).select("e.u", "e.v", F.col("e.is_pref").alias("now")).distinct()
    new_arcs = cut(arcs.join(both, ["u", "v"], "left").withColumn("is_pref", F.coalesce("now", "is_pref")).drop("now").withColumn("x", F.when(F.col("is_pref"), 0).otherwise(F.col("w")).cast("long")).select("u", "v", "w", "is_pref", "x"))
    ends = both.select(F.col("u").alias("node")).distinct()
    touched_zones = zones.join(ends, "node", "left_semi").select("zone_id").distinct()
    members = zones.join(touched_zones, "zone_id", "left_semi").select("node")
    touched = cut(members.unionByName(ends).distinct())
    inside = new_arcs.filter("is_pref").join(touched.select(F.col("node").alias("u")), "u", "left_semi").join(touched.select(F.col("node").alias("v")), "v", "left_semi")
    rebuilt = components(inside.select("u", "v"))
    old = zones.join(touched, "node", "left_anti").select("node", "zone_id")
    new_zones = cut(old.unionByName(rebuilt))
    # names of contracted nodes that may have changed: old and new ones of the touched nodes
    names = cut(touched.unionByName(touched_zones.select(F.col("zone_id").alias("node"))).unionByName(rebuilt.select(F.col("zone_id").alias("node"))).distinct())
    kept = carcs.join(names.select(F.col("node").alias("cu")), "cu", "left_anti").join(names.select(F.col("node").alias("cv")), "cv", "left_anti")
    near = new_arcs.join(touched.select(F.col("node").alias("u")), "u", "left_semi").unionByName(new_arcs.join(touched.select(F.col("node").alias("v")), "v", "left_semi")).distinct()
    return new_arcs, new_zones, cut(kept.unionByName(contract(near, new_zones)))


def blended(arcs: DataFrame, queries: DataFrame, in_cost: int, out_cost: int) -> DataFrame:
    """(qid, cost): least in_cost * inside time + out_cost * outside time."""
    priced = arcs.withColumn("_b", in_cost * (F.col("w") - F.col("x")) + out_cost * F.col("x"))
    return p2p(priced, queries, "_b")
