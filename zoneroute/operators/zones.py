"""Zones: components of the preferred subnet, and generators of preferred subnets."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from zoneroute import storage
from zoneroute.operators import local
from zoneroute.operators.network import mark_induced, node_roles
from zoneroute.operators.shortest import multi_source
from zoneroute.storage import cut


def components(edges: DataFrame, limit: int = 200) -> DataFrame:
    """(node, zone_id) for the nodes of undirected edges (u, v): in one task up to ``storage.LOCAL_ARCS``, else least label by propagation,
    with pointer jumping each round."""
    edges = cut(edges.select("u", "v"))
    if edges.count() <= storage.LOCAL_ARCS:
        return local.components(edges)
    sym = cut(edges.select(F.explode(F.array(F.struct("u", "v"), F.struct(F.col("v").alias("u"), F.col("u").alias("v")))).alias("e")).select("e.u", "e.v").distinct())
    label = cut(sym.groupBy(F.col("u").alias("node")).agg(F.least(F.min("v"), F.min("u")).alias("zone_id")).withColumn("fresh", F.lit(True)))
    for _ in range(limit):
        if label.filter("fresh").isEmpty():
            break
        near = sym.join(label.select(F.col("node").alias("v"), "zone_id"), "v").groupBy(F.col("u").alias("node")).agg(F.min("zone_id").alias("near"))
        low = label.join(near, "node").select("node", "zone_id", F.least("zone_id", "near").alias("low"))
        jump = low.select(F.col("node").alias("via"), F.col("low").alias("far"))
        label = cut(low.join(jump, low["low"] == jump["via"], "left").select("node", F.least("low", F.coalesce("far", "low")).alias("zone_id"), (F.least("low", F.coalesce("far", "low")) < F.col("zone_id")).alias("fresh")))
    else:
        raise RuntimeError(f"components still change after {limit} rounds")
    return label.select("node", "zone_id")


def strong_components(arcs: DataFrame, limit: int = 10_000) -> DataFrame:
    """(node, zone_id) of the strongly connected components of directed arcs: rounds of forward and backward reach from pivots.

    In each round every remaining node takes the least node that reaches it (its colour); a colour's component is what its
    root also reaches backwards inside the colour. The rest goes on.
    """
    left = cut(arcs.select("u", "v").filter("u <> v").distinct())
    nodes = cut(arcs.select(F.explode(F.array("u", "v")).alias("node")).distinct())
    done = None
    for _ in range(limit):
        # nodes without an arc in or out are components of their own, layer by layer
        while True:
            inner = cut(nodes.join(left.select(F.col("u").alias("node")).distinct(), "node", "left_semi").join(left.select(F.col("v").alias("node")).distinct(), "node", "left_semi"))
            bare = cut(nodes.join(inner, "node", "left_anti").select("node", F.col("node").alias("zone_id")))
            if bare.isEmpty():
                break
            done = bare if done is None else cut(done.unionByName(bare))
            nodes = inner
            left = cut(left.join(nodes.select(F.col("node").alias("u")), "u", "left_semi").join(nodes.select(F.col("node").alias("v")), "v", "left_semi"))
        if nodes.isEmpty():
            break
        colour = cut(nodes.select("node", F.col("node").alias("c"), F.lit(True).alias("fresh")))
        while not colour.filter("fresh").isEmpty():
            seen = colour.filter("fresh").select(F.col("node").alias("u"), "c").join(left, "u").groupBy(F.col("v").alias("node")).agg(F.min("c").alias("n"))
            colour = cut(colour.join(seen, "node", "left").select("node", F.least("c", F.coalesce("n", "c")).alias("c"), (F.coalesce("n", "c") < F.col("c")).alias("fresh")))
        a, b = colour.select(F.col("node").alias("u"), F.col("c").alias("cu")), colour.select(F.col("node").alias("v"), F.col("c").alias("cv"))
        inside = cut(left.join(a, "u").join(b, "v").filter("cu = cv").select("u", "v"))
        reach = cut(colour.filter("node = c").select("node", "c", F.lit(True).alias("fresh")))
        while not reach.filter("fresh").isEmpty():
            more = reach.filter("fresh").select(F.col("node").alias("v"), "c").join(inside, "v").select(F.col("u").alias("node"), "c").distinct()
            reach = cut(reach.select("node", "c", F.lit(False).alias("fresh")).unionByName(more.join(reach.select("node"), "node", "left_anti").withColumn("fresh", F.lit(True))))
        found = reach.select("node", F.col("c").alias("zone_id"))
        done = found if done is None else cut(done.unionByName(found))
        nodes = cut(nodes.join(found, "node", "left_anti"))
        left = cut(inside.join(nodes.select(F.col("node").alias("u")), "u", "left_semi").join(nodes.select(F.col("node").alias("v")), "v", "left_semi"))
    else:
        raise RuntimeError(f"components are left after {limit} rounds")
    return done if done is not None else nodes.select("node", F.col("node").alias("zone_id"))


def zones_of(arcs: DataFrame, directed: bool = False) -> DataFrame:
    """(node, zone_id, role): connected (or strongly connected) components of the preferred arcs; zone_id is the least node."""
    preferred = arcs.filter("is_pref")
    found = strong_components(preferred) if directed else components(preferred.select("u", "v"))
    return found.join(node_roles(arcs), "node").select("node", "zone_id", "role")


def neighbourhoods(nodes: DataFrame, blocks: int) -> DataFrame:
    """(node, block): a grid of about ``blocks`` coordinate blocks over nodes (node, gx, gy)."""
    side = max(1, int(round(blocks**0.5)))
    top = nodes.agg(F.max("gx"), F.max("gy")).first()
    wide, high = -(-(int(top[0] or 0) + 1) // side), -(-(int(top[1] or 0) + 1) // side)
    return nodes.select("node", "gx", "gy", F.expr(f"(gy div {high}) * {side} + (gx div {wide})").alias("block"))


def voronoi(arcs: DataFrame, seeds: DataFrame) -> DataFrame:
    """(node, block, dist): every node goes to its nearest seed (column node), ties to the smaller seed."""
    packed = multi_source(arcs.withColumn("_w", F.shiftleft("w", 31)), seeds.select(F.lit(0).cast("long").alias("src"), "node", F.col("node").alias("cost")), "_w", packed=True)
    return packed.select("node", F.col("cost").bitwiseAND(F.lit((1 << 31) - 1)).alias("block"), F.shiftright("cost", 31).alias("dist"))


def centres(blocks: DataFrame) -> DataFrame:
    """(block, node): the node nearest to its block's mean; squares of count-scaled offsets keep it in integers."""
    mean = blocks.groupBy("block").agg(F.count("*").alias("c"), F.sum("gx").alias("sx"), F.sum("gy").alias("sy"))
    off = blocks.join(mean, "block").withColumn("off", (F.col("gx") * F.col("c") - F.col("sx")) ** 2 + (F.col("gy") * F.col("c") - F.col("sy")) ** 2)
    return off.groupBy("block").agg(F.min(F.struct(F.col("off").cast("long"), "node")).alias("m")).select("block", "m.node")


def pick(df: DataFrame, key: str, count: int, seed: int) -> DataFrame:
    """``count`` rows of the least congruential rank of an integer key: the same choice in every engine."""
    return df.orderBy(F.expr(f"({key} * 7919 + {seed}) % 10007"), key).limit(count)


def balls(arcs: DataFrame, centre_nodes: DataFrame, radius: int) -> DataFrame:
    """(centre, node, dist): nodes within the radius of each centre (column node)."""
    seeds = centre_nodes.select(F.col("node").alias("src"), "node", F.lit(0).cast("long").alias("cost"))
    return multi_source(arcs, seeds, "w", radius).select(F.col("src").alias("centre"), "node", F.col("cost").alias("dist"))


def ball_network(arcs: DataFrame, nodes: DataFrame, zones: int, radius: int, blocks: int = 1024, seed: int = 7, same_ball: bool = False) -> DataFrame:
    """arcs marked by the published generator: balls around ``zones`` random neighbourhood centres; an edge is preferred if both
    ends lie in the union of the balls (or in one ball, with ``same_ball``)."""
    chosen = pick(centres(neighbourhoods(nodes, blocks)), "block", zones, seed)
    inside = cut(balls(arcs, chosen.select("node"), radius))
    if not same_ball:
        return mark_induced(arcs, inside)
    a, b = inside.select("centre", F.col("node").alias("u")), inside.select("centre", F.col("node").alias("v"))
    together = arcs.select("u", "v").join(a, "u").join(b, ["centre", "v"]).select("u", "v").distinct().withColumn("hit", F.lit(True))
    marked = arcs.select("u", "v", "w").join(together, ["u", "v"], "left").withColumn("is_pref", F.coalesce("hit", F.lit(False)))
    return marked.select("u", "v", "w", "is_pref", F.when(F.col("is_pref"), 0).otherwise(F.col("w")).cast("long").alias("x"))


def visited_nodes(events: DataFrame, least: int) -> DataFrame:
    """(node, visits): places with at least so many events."""
    place = (F.col("user_id") * 10 + F.get_json_object("props", "$.k").cast("long") % 10).alias("node")
    return events.select(place).filter("node is not null").groupBy("node").agg(F.count("*").alias("visits")).filter(F.col("visits") >= least)
