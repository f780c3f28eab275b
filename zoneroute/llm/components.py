"""Connected components of an edge table by alternating star contractions, without collecting anything but a checksum."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from zoneroute.llm.session_io import drop, stored


def _both(edges: DataFrame) -> DataFrame:
    return edges.select(F.explode(F.array(F.struct("u", "v"), F.struct(F.col("v").alias("u"), F.col("u").alias("v")))).alias("e")).select("e.u", "e.v")


#: What nodes are tied to is broadcast only where the counted edges are at most as many as this (16 bytes each).
BROADCAST_EDGES = 500_000


def _large_star(edges: DataFrame, small: bool) -> DataFrame:
    """Every larger neighbour of a node is tied to the least of the node and its neighbours."""
    sym = _both(edges)
    least = sym.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
    least = F.broadcast(least) if small else least
    return sym.filter("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).filter("u <> v").distinct()


def _small_star(edges: DataFrame, small: bool) -> DataFrame:
    """A node and its smaller neighbours are tied to the least of them; edges point from larger to smaller."""
    down = edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
    least = down.groupBy("u").agg(F.min("v").alias("m"))
    tied = down.join(F.broadcast(least) if small else least, "u").select(F.col("v").alias("u"), F.col("m").alias("v"))
    return tied.unionByName(least.select("u", F.col("m").alias("v"))).filter("u <> v").distinct()


def components(edges: DataFrame, limit: int = 60) -> DataFrame:
    """(node, root) for every node of an edge (u, v); the root is the least node of the component. Null ends and loops are ignored."""
    now = stored(edges.select("u", "v").filter("u <> v").distinct(), "edges")
    before, rows = None, now.count()
    for _ in range(limit):
        small = rows <= BROADCAST_EDGES  # a round makes no more edges than there were, and one for each node at most
        last, now = now, stored(_small_star(_large_star(now, small), small), "edges")
        drop(last)
        row = now.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if tuple(row) == before:
            break
        before, rows = tuple(row), row[0]
    else:
        raise RuntimeError("components did not settle")
    return now.select(F.col("u").alias("node"), F.col("v").alias("root")).unionByName(now.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct())
