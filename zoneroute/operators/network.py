"""Networks: arcs from edges, checks, preferred edges, roles of nodes."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def build_arcs(edges: DataFrame, directed: bool = False) -> DataFrame:
    """(u, v, w): both directions of each edge unless directed, the least of parallel edges, no loops."""
    arcs = edges.select("u", "v", "w")
    if not directed:
        arcs = arcs.select(F.explode(F.array(F.struct("u", "v", "w"), F.struct(F.col("v").alias("u"), F.col("u").alias("v"), "w"))).alias("e")).select("e.*")
    return arcs.filter("u <> v").groupBy("u", "v").agg(F.min("w").alias("w"))


def validate_network(nodes: DataFrame, arcs: DataFrame, directed: bool = False) -> DataFrame:
    """(kind, u, v): what is wrong with a network; no rows if nothing is."""
    ends = nodes.select(F.col("node").alias("n")).distinct()
    found = [
        arcs.filter("u is null or v is null or w is null").select(F.lit("null").alias("kind"), "u", "v"),
        arcs.filter("w <= 0").select(F.lit("weight").alias("kind"), "u", "v"),
        arcs.filter("u = v").select(F.lit("loop").alias("kind"), "u", "v"),
        arcs.join(ends, arcs["u"] == ends["n"], "left_anti").select(F.lit("tail").alias("kind"), "u", "v"),
        arcs.join(ends, arcs["v"] == ends["n"], "left_anti").select(F.lit("head").alias("kind"), "u", "v"),
    ]
    if not directed:
        a, b = arcs.alias("a"), arcs.alias("b")
        back = a.join(b, (F.col("a.u") == F.col("b.v")) & (F.col("a.v") == F.col("b.u")) & (F.col("a.w") == F.col("b.w")), "full_outer")
        found.append(back.filter("b.u is null").select(F.lit("one way").alias("kind"), F.col("a.u").alias("u"), F.col("a.v").alias("v")))
    out = found[0]
    for more in found[1:]:
        out = out.unionByName(more)
    return out


def mark_preferred(arcs: DataFrame, pref_edges: DataFrame) -> DataFrame:
    """arcs with is_pref (the edge is listed, in either direction) and x (weight outside)."""
    listed = pref_edges.select(F.explode(F.array(F.struct("u", "v"), F.struct(F.col("v").alias("u"), F.col("u").alias("v")))).alias("e")).select("e.u", "e.v").distinct().withColumn("hit", F.lit(True))
    marked = arcs.select("u", "v", "w").join(listed, ["u", "v"], "left").withColumn("is_pref", F.coalesce("hit", F.lit(False)))
    return marked.select("u", "v", "w", "is_pref", F.when(F.col("is_pref"), F.lit(0)).otherwise(F.col("w")).cast("long").alias("x"))


def mark_induced(arcs: DataFrame, pref_nodes: DataFrame) -> DataFrame:
    """An edge is preferred if both of its ends are among the nodes."""
    inside = pref_nodes.select("node").distinct()
    a, b = inside.select(F.col("node").alias("u"), F.lit(True).alias("pu")), inside.select(F.col("node").alias("v"), F.lit(True).alias("pv"))
    marked = arcs.select("u", "v", "w").join(a, "u", "left").join(b, "v", "left").withColumn("is_pref", F.col("pu").isNotNull() & F.col("pv").isNotNull())
    return marked.select("u", "v", "w", "is_pref", F.when(F.col("is_pref"), F.lit(0)).otherwise(F.col("w")).cast("long").alias("x"))


def node_roles(arcs: DataFrame) -> DataFrame:
    """(node, role): interior (all edges preferred), rim (some), outside (none)."""
    by = arcs.groupBy(F.col("u").alias("node")).agg(F.bool_and("is_pref").alias("every"), F.bool_or("is_pref").alias("some"))
    return by.select("node", F.when(F.col("every"), "interior").when(F.col("some"), "rim").otherwise("outside").alias("role"))


def reverse(arcs: DataFrame) -> DataFrame:
    return arcs.withColumns({"u": F.col("v"), "v": F.col("u")})


def degree_histogram(arcs: DataFrame) -> DataFrame:
    return arcs.groupBy("u").agg(F.count("*").alias("degree")).groupBy("degree").agg(F.count("*").alias("nodes"))
