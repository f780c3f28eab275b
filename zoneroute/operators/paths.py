"""Labels of given paths, and paths from predecessors."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from zoneroute.storage import cut


def path_label(paths: DataFrame, arcs: DataFrame, key: str = "pid", path: str = "path") -> DataFrame:
    """(key, t, x, n_edges, connected, is_simple) of paths given as arrays of nodes."""
    steps = paths.select(key, F.posexplode(F.expr(f"transform(sequence(1, greatest(size({path}) - 1, 1)), i -> struct(get({path}, i - 1) AS u, get({path}, i) AS v))")).alias("at", "e")).select(key, "at", "e.u", "e.v").filter("v is not null")
    measured = steps.join(arcs.select("u", "v", "w", "x"), ["u", "v"], "left")
    sums = measured.groupBy(key).agg(F.sum("w").alias("t"), F.sum("x").alias("x"), F.count("*").alias("n_edges"), F.bool_and(F.col("w").isNotNull()).alias("connected"))
    shape = paths.select(key, (F.size(F.array_distinct(path)) == F.size(path)).alias("is_simple"))
    joined = shape.join(sums, key, "left")
    return joined.select(key, F.coalesce("t", F.lit(0)).cast("long").alias("t"), F.coalesce("x", F.lit(0)).cast("long").alias("x"), F.coalesce("n_edges", F.lit(0)).cast("long").alias("n_edges"), F.coalesce("connected", F.lit(True)).alias("connected"), "is_simple")


def path_plane(paths: DataFrame, arcs: DataFrame, eps_pm: int, key: str = "pid", group: str = "qid") -> DataFrame:
    """(group, key, t, x, in_skyline, qualifies): the points of all given paths of a query in the plane of both costs."""
    from zoneroute.operators.skyline import skyline

    points = paths.select(group, key).join(path_label(paths, arcs, key), key)
    kept = skyline(points.select(group, "t", "x").distinct(), group).withColumn("hit", F.lit(True))
    least = points.groupBy(group).agg(F.min("t").alias("dist"))
    marked = points.join(kept, [group, "t", "x"], "left").join(least, group)
    return marked.select(group, key, "t", "x", F.coalesce("hit", F.lit(False)).alias("in_skyline"), (F.col("t") * 1000 <= (1000 + eps_pm) * F.col("dist")).alias("qualifies"))


def rebuild_paths(state: DataFrame, ends: DataFrame) -> DataFrame:
    """(src, goal, path): predecessors of (src, node, pred) followed from each (src, goal) back to the start.

    Pointers are doubled: each round joins path pieces of equal power-of-two length, so rounds are the logarithm of the hops.
    """
    tree = state.select("src", "node", "pred")
    piece = cut(tree.select("src", "node", F.col("pred").alias("back"), F.array("node").alias("nodes")))
    for _ in range(64):
        if piece.filter("back is not null").isEmpty():
            break
        far = piece.select("src", F.col("node").alias("back"), F.col("back").alias("b2"), F.col("nodes").alias("n2"))
        piece = cut(piece.join(far, ["src", "back"], "left").select("src", "node", F.col("b2").alias("back"), F.concat(F.coalesce("n2", F.array().cast("array<bigint>")), "nodes").alias("nodes")))
    else:
        raise RuntimeError("predecessors run in a circle")
    wanted = ends.select("src", F.col("goal").alias("node"))
    return piece.join(wanted, ["src", "node"]).select("src", F.col("node").alias("goal"), F.col("nodes").alias("path"))


def follow_paths(state: DataFrame, ends: DataFrame, limit: int = 100_000) -> DataFrame:
    """As ``rebuild_paths`` for few ends: one hop a round, only along the wanted paths."""
    tree = state.select("src", F.col("node").alias("head"), "pred")
    now = cut(ends.select("src", "goal", F.array("goal").alias("path"), F.col("goal").alias("head")))
    done = None
    for _ in range(limit):
        nxt = cut(now.join(tree, ["src", "head"]).select("src", "goal", F.when(F.col("pred").isNull(), F.col("path")).otherwise(F.array_prepend("path", F.col("pred"))).alias("path"), F.col("pred").alias("head")))
        ended = nxt.filter("head is null").select("src", "goal", "path")
        done = ended if done is None else done.unionByName(ended)
        now = nxt.filter("head is not null")
        if now.isEmpty():
            break
    else:
        raise RuntimeError(f"paths of more than {limit} arcs")
    return done
