"""Contraction hierarchies in rounds of independent sets; queries are one join of hub labels."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from zoneroute import storage
from zoneroute.operators import local
from zoneroute.operators.local import TOP
from zoneroute.operators.paths import follow_paths
from zoneroute.operators.shortest import multi_source
from zoneroute.storage import cut


@dataclass
class Hierarchy:
    """levels (node, level); arcs (u, v, w, mid) with the shortcuts; mid is null for original arcs."""

    levels: DataFrame
    arcs: DataFrame
    rounds: int
    core: int


def build_hierarchy(arcs: DataFrame, core: int = 64, max_degree: int = 12, max_rounds: int = 200) -> Hierarchy:
    """Contracts, in each round, nodes whose priority (edge difference, then a hash) is least among their neighbours.

    A shortcut is left out if an arc or a way over one other node is as short (a witness); more shortcuts than needed never harm
    the answers. Rounds end when at most ``core`` nodes are left or none may be contracted; these form the core. Up to
    ``storage.LOCAL_ARCS`` arcs the rounds run inside one task.
    """
    left = cut(arcs.select("u", "v", "w", F.lit(None).cast("long").alias("mid")))
    if left.count() <= storage.LOCAL_ARCS:
        rows = local.hierarchy(left, core, max_degree, max_rounds)
        levels = rows.filter("kind = 1").select(F.col("u").alias("node"), F.col("w").cast("int").alias("level"))
        return Hierarchy(levels, rows.filter("kind = 0").select("u", "v", "w", "mid"), int(rows.filter("kind = 2").first()["w"]), levels.filter(F.col("level") == TOP).count())
    every = left
    levels, rounds = None, 0
    for rounds in range(1, max_rounds + 1):
        degree = left.groupBy(F.col("u").alias("node")).agg(F.count("*").alias("deg"))
        size = degree.count()
        if size <= core:
            break
        a, b = left.alias("a"), left.alias("b")
        small = degree.filter(F.col("deg") <= max_degree).select("node", "deg")
        # edge difference before witnesses: deg (deg - 1) / 2 - deg grows with deg, so deg orders it
        rank = small.select("node", (F.col("deg") * (1 << 40) + F.xxhash64("node").bitwiseAND(F.lit((1 << 40) - 1))).alias("rank"))
        rank = cut(rank)
        near = left.select("u", "v").join(rank.select(F.col("node").alias("v"), F.col("rank").alias("other")), "v").groupBy(F.col("u").alias("node")).agg(F.min("other").alias("other"))
        chosen = cut(rank.join(near, "node", "left").filter("other is null or rank < other").select("node"))
        if chosen.isEmpty():
            break
        ins = a.join(chosen, F.col("a.v") == F.col("node")).select(F.col("a.u").alias("p"), "node", F.col("a.w").alias("wi"))
        pairs = ins.join(b, F.col("node") == F.col("b.u")).filter("p <> v").select(F.col("p").alias("u"), "v", (F.col("wi") + F.col("b.w")).alias("w"), F.col("node").alias("mid"))
        best = cut(pairs.groupBy("u", "v").agg(F.min("w").alias("w"), F.min_by("mid", "w").alias("mid")))
        rest = cut(left.join(chosen.select(F.col("node").alias("u")), "u", "left_anti").join(chosen.select(F.col("node").alias("v")), "v", "left_anti"))
        c, d = rest.alias("c"), rest.alias("d")
        via = best.select("u", "v").alias("s").join(c, F.col("s.u") == F.col("c.u")).join(d, (F.col("c.v") == F.col("d.u")) & (F.col("d.v") == F.col("s.v"))).groupBy(F.col("s.u").alias("u"), F.col("s.v").alias("v")).agg(F.min(F.col("c.w") + F.col("d.w")).alias("seen"))
        needed = cut(best.join(via, ["u", "v"], "left").filter("seen is null or w < seen").select("u", "v", "w", "mid"))
        left = cut(rest.unionByName(needed).groupBy("u", "v").agg(F.min("w").alias("w"), F.min_by("mid", "w").alias("mid")))
        every = cut(every.unionByName(needed).groupBy("u", "v").agg(F.min("w").alias("w"), F.min_by("mid", "w").alias("mid")))
        placed = chosen.withColumn("level", F.lit(rounds))
        levels = placed if levels is None else cut(levels.unionByName(placed))
    top = cut(left.select(F.col("u").alias("node")).distinct().withColumn("level", F.lit(TOP)))
    nodes = arcs.select(F.explode(F.array("u", "v")).alias("node")).distinct()
    placed = top if levels is None else levels.unionByName(top.join(levels, "node", "left_anti"))
    rest = nodes.join(placed, "node", "left_anti").withColumn("level", F.lit(rounds + 1))
    return Hierarchy(cut(placed.unionByName(rest)), every, rounds, top.count())


def upward_arcs(ch: Hierarchy) -> DataFrame:
    """Arcs that rise, and those inside the core."""
    lu, lv = ch.levels.select(F.col("node").alias("u"), F.col("level").alias("lu")), ch.levels.select(F.col("node").alias("v"), F.col("level").alias("lv"))
    return ch.arcs.join(lu, "u").join(lv, "v").filter(f"lu < lv or (lu = {TOP} and lv = {TOP})").select("u", "v", "w", "mid")


def hub_labels(ch: Hierarchy, nodes: DataFrame) -> DataFrame:
    """(node, hub, dist, pred): all that each node reaches upwards (undirected networks: the same both ways)."""
    seeds = nodes.select(F.col("node").alias("src"), "node", F.lit(0).cast("long").alias("cost")).distinct()
    return multi_source(upward_arcs(ch), seeds).select(F.col("src").alias("node"), F.col("node").alias("hub"), F.col("cost").alias("dist"), "pred")


def hub_query(labels: DataFrame, queries: DataFrame) -> DataFrame:
    """(qid, cost): the best common hub of both ends; an equi-join and an aggregation, no iteration."""
    a = labels.select(F.col("node").alias("s"), "hub", F.col("dist").alias("ds"))
    b = labels.select(F.col("node").alias("t"), "hub", F.col("dist").alias("dt"))
    return queries.select("qid", "s", "t").join(a, "s").join(b, ["t", "hub"]).groupBy("qid").agg(F.min(F.col("ds") + F.col("dt")).alias("cost"))


def hub_routes(ch: Hierarchy, labels: DataFrame, queries: DataFrame) -> DataFrame:
    """(qid, u, v): original arcs of a shortest route of each query, by way of its best hub; both halves run upwards and are unpacked."""
    a = labels.select(F.col("node").alias("s"), "hub", F.col("dist").alias("ds"))
    b = labels.select(F.col("node").alias("t"), "hub", F.col("dist").alias("dt"))
    best = cut(queries.select("qid", "s", "t").join(a, "s").join(b, ["t", "hub"]).groupBy("qid", "s", "t").agg(F.min(F.struct((F.col("ds") + F.col("dt")).alias("cost"), "hub")).alias("m")).select("qid", "s", "t", "m.hub"))
    ends = best.select("qid", F.col("s").alias("src"), F.col("hub").alias("goal")).unionByName(best.select("qid", F.col("t").alias("src"), F.col("hub").alias("goal")))
    state = labels.select(F.col("node").alias("src"), F.col("hub").alias("node"), "pred")
    paths = follow_paths(state, ends.select("src", "goal").distinct())
    pairs = F.expr("filter(transform(path, (n, i) -> struct(n AS u, get(path, i + 1) AS v)), h -> h.v IS NOT NULL)")
    hops = paths.select(F.struct("src", "goal").alias("key"), F.posexplode(pairs).alias("at", "h")).select("key", F.array(F.col("at").cast("long")).alias("ord"), "h.u", "h.v")
    real = unpack(ch, hops).select("key.src", "key.goal", "u", "v")
    return ends.join(real, ["src", "goal"]).select("qid", "u", "v")


def unpack(ch: Hierarchy, hops: DataFrame, limit: int = 64) -> DataFrame:
    """(key, ord, u, v): original arcs of routes given as (key, ord array<long>, u, v); shortcuts are opened until none is left."""
    table = ch.arcs.select("u", "v", "mid")
    now = hops
    for _ in range(limit):
        opened = cut(now.join(table, ["u", "v"]))
        if opened.filter("mid is not null").isEmpty():
            return opened.select("key", "ord", "u", "v")
        plain = opened.filter("mid is null").select("key", "ord", "u", "v")
        first = opened.filter("mid is not null").select("key", F.concat("ord", F.array(F.lit(0).cast("long"))).alias("ord"), "u", F.col("mid").alias("v"))
        second = opened.filter("mid is not null").select("key", F.concat("ord", F.array(F.lit(1).cast("long"))).alias("ord"), F.col("mid").alias("u"), "v")
        now = plain.unionByName(first).unionByName(second)
    raise RuntimeError(f"shortcuts are left after {limit} rounds")
