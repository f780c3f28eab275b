"""Bounded-detour paths in bulk: bound-tightening label search, the full two-criteria skyline search, and enumeration.

All queries of a batch run together. A round expands the live labels, prunes candidates before they move, tightens every query's
bound, and keeps the labels that no other at the same node dominates. Prune rules are switches; answers don't depend on them.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from zoneroute.operators import local, local_labels
from zoneroute.operators.bounds import joint_bounds, landmark_bounds, resolve_limits
from zoneroute.operators.local import Roads
from zoneroute.operators.shortest import p2p
from zoneroute.operators.skyline import skyline
from zoneroute.storage import Side, cut, drop, rounds_partitions
from zoneroute.types import LABEL_MASK, pack

ALL_RULES = frozenset({"time", "dom", "bound", "close"})


@dataclass
class Found:
    """answers: qid, found, t, x, dist; labels: kept labels with predecessors; counters: generated, kept, rounds."""

    answers: DataFrame
    labels: DataFrame
    generated: int
    kept: int
    rounds: int


def enumerate_paths(arcs: DataFrame, queries: DataFrame, max_hops: int = 64) -> DataFrame:
    """(qid, pid, path, t, x): all simple routes of each query; for tiny networks."""
    side = Side(arcs.select("u", "v", "w", "x"))
    now = queries.select("qid", "s", F.col("t").alias("goal"), F.array("s").alias("path"), F.lit(0).cast("long").alias("t"), F.lit(0).cast("long").alias("x"), F.col("s").alias("head"))
    done = now.filter("head = goal").select("qid", "path", "t", "x")
    now = cut(now.filter("head <> goal"))
    for _ in range(max_hops):
        grown = now.join(side.ready, F.col("head") == F.col("u")).filter(~F.array_contains("path", F.col("v")))
        grown = cut(grown.select("qid", "s", "goal", F.array_append("path", F.col("v")).alias("path"), (F.col("t") + F.col("w")).alias("t"), (now["x"] + side.ready["x"]).alias("x"), F.col("v").alias("head")))
        done = done.unionByName(grown.filter("head = goal").select("qid", "path", "t", "x"))
        now = grown.filter("head <> goal")
        if now.isEmpty():
            break
    else:
        raise RuntimeError(f"routes of more than {max_hops} arcs")
    return done.withColumn("pid", F.array_join("path", ","))


def _keep_pareto(labels: DataFrame, parts: int) -> DataFrame:
    """Labels that no other at their (qid, node) dominates; of equal ones an old one, else the one of the least predecessor."""
    w = Window.partitionBy("qid", "node").orderBy("t", "x", F.col("fresh"), "pred_node", "pred_t")
    before = w.rowsBetween(Window.unboundedPreceding, -1)
    marked = labels.repartition(parts, "qid", "node").withColumn("_least", F.min("x").over(before))
    return marked.filter(F.col("_least").isNull() | (F.col("x") < F.col("_least"))).drop("_least")


def bound_tightening_search(
    arcs: DataFrame, queries: DataFrame, completions: DataFrame | None = None, mode: str = "relative", rules: frozenset = ALL_RULES, settle: bool = True, max_rounds: int = 100_000, max_labels: int = 50_000_000
) -> Found:
    """Least-outside path within the time limit of each query (qid, s, t, eps_pm; or slack with mode absolute).

    Rules: time (no completion fits the limit), bound (the best completion exceeds the query's bound), dom (dominated at the node), close
    (a node whose outside-first completion fits keeps only labels before that one). ``settle``: a label whose outside-first
    completion fits is answered by it and is not expanded. Without time and dom together the search may not end in
    reasonable time; ``max_labels`` stops it. Arcs within ``LOCAL_ARCS`` are searched inside tasks, where the completions are made too.
    """
    spark = arcs.sparkSession
    roads = _local_roads(arcs) if "dom" in rules else None
    if roads is not None:
        return _found(queries, *local_labels.bounded(roads, queries, mode, rules, settle, max_labels))
    compl = cut(joint_bounds(arcs, queries.select(F.col("t").alias("node")), _time_limits(arcs, queries, mode))) if completions is None else completions
    limits = cut(resolve_limits(queries, compl, mode))
    roads, known, asked = Side(arcs.select("u", "v", "w", F.col("x").alias("wx"))), Side(compl), Side(limits)
    parts = rounds_partitions(spark, max(roads.rows, known.rows // 4))
    seed = limits.join(known.ready, (F.col("tgt") == F.col("t")) & (F.col("node") == F.col("s")))
    state = seed.select("qid", F.col("t").alias("goal"), "limit_t", F.col("s").alias("node"), F.lit(0).cast("long").alias("t"), F.lit(0).cast("long").alias("x"), F.lit(None).cast("long").alias("pred_node"), F.lit(None).cast("long").alias("pred_t"), "tf_t", "tf_x", "of_x", "of_t")
    fresh = (F.col("node") != F.col("goal")) & ~_fits(settle)
    state = cut(state.withColumn("fresh", fresh).coalesce(parts))
    first = asked.ready.select("qid", "bound_x")
    generated, rounds, live = 0, 0, state.filter("fresh").count()
    while live:
        if rounds >= max_rounds:
            raise RuntimeError(f"{live} labels are still live after {rounds} rounds")
        bound = _tightened(first, state)
        bound = F.broadcast(bound) if asked.small else bound
        old = state.withColumn("fresh", F.lit(False))
        grown = state.filter("fresh").join(roads.ready, F.col("node") == F.col("u"))
        grown = grown.select("qid", "goal", "limit_t", F.col("v").alias("to"), (F.col("t") + F.col("w")).alias("t"), (F.col("x") + F.col("wx")).alias("x"), F.col("node").alias("pred_node"), F.col("t").alias("pred_t"))
        found = grown.join(known.ready, (F.col("tgt") == F.col("goal")) & (F.col("to") == known.ready["node"])).select("qid", "goal", "limit_t", F.col("to").alias("node"), "t", "x", "pred_node", "pred_t", "tf_t", "tf_x", "of_x", "of_t")
        if "time" in rules:
            found = found.filter(F.col("t") + F.col("tf_t") <= F.col("limit_t"))
        both = old.unionByName(found.withColumn("fresh", F.lit(True)))
        if "bound" in rules:  # candidates before they move, and labels kept before the bound fell
            both = both.join(bound, "qid").filter(F.col("x") + F.col("of_x") <= F.col("bound_x")).drop("bound_x")
        if "dom" in rules:
            both = _keep_pareto(both, parts)
        if "close" in rules:
            closing = F.min(F.when(_fits(True), F.struct("x", "t"))).over(Window.partitionBy("qid", "node"))
            both = both.withColumn("_close", closing).filter(F.col("_close").isNull() | (F.struct("x", "t") <= F.col("_close"))).drop("_close")
        before, state = state, cut(both.withColumn("fresh", F.col("fresh") & fresh))
        drop(before)
        counted = state.agg(F.count("*"), F.count_if("fresh")).first()
        live = counted[1]
        generated += live
        rounds += 1
        if generated > max_labels:
            raise RuntimeError(f"more than {max_labels} labels; tighten the limit or turn the rules on")
    arrived = state.filter(_fits(True)) if settle else state.filter((F.col("node") == F.col("goal")) & (F.col("t") <= F.col("limit_t")))
    best = arrived.groupBy("qid").agg(F.min(F.struct((F.col("x") + F.col("of_x")).alias("x"), (F.col("t") + F.col("of_t")).alias("t"))).alias("b"))
    answers = queries.select("qid").join(limits.select("qid", "dist"), "qid", "left").join(best, "qid", "left").select("qid", F.col("b").isNotNull().alias("found"), "b.t", "b.x", "dist")
    return Found(answers, state, generated, state.count(), rounds)


def _local_roads(arcs: DataFrame) -> Roads | None:
    """The network for searches inside tasks, or None if it is too large for them or an arc takes no time."""
    roads = Roads.collect(arcs, "w", "x")
    return roads if roads is not None and roads.costs[0].min(initial=1) > 0 else None


def _found(queries: DataFrame, answers: DataFrame, labels: DataFrame) -> Found:
    done = answers.agg(*(F.coalesce(f(c), F.lit(0)) for f, c in ((F.sum, "made"), (F.sum, "kept"), (F.max, "spans")))).first()
    full = queries.select("qid").join(answers, "qid", "left").select("qid", F.col("x").isNotNull().alias("found"), "t", "x", "dist")
    return Found(full, labels, *done)


def _time_limits(arcs: DataFrame, queries: DataFrame, mode: str) -> DataFrame:
    """(tgt, limit_t): what the reverse sweep of a target may cost, from the distances of its queries; no route within a limit leaves that range."""
    far = p2p(arcs, queries).join(queries, "qid")
    limit = F.expr("((1000 + eps_pm) * cost) div 1000") if mode == "relative" else F.col("cost") + F.col("slack")
    return cut(far.select(F.col("t").alias("tgt"), limit.cast("long").alias("limit_t")))


def _fits(switch: bool):
    """The label's outside-first completion is within the limit."""
    return (F.col("t") + F.col("of_t") <= F.col("limit_t")) if switch else F.lit(False)


def _tightened(first: DataFrame, labels: DataFrame) -> DataFrame:
    """(qid, bound_x): the least outside time of a completion that fits. Labels that set it leave only for better ones."""
    value = F.least(F.when(_fits(True), F.col("x") + F.col("of_x")), F.when(F.col("t") + F.col("tf_t") <= F.col("limit_t"), F.col("x") + F.col("tf_x")))
    found = labels.select("qid", value.alias("bound_x")).filter("bound_x is not null")
    return first.unionByName(found).groupBy("qid").agg(F.min("bound_x").alias("bound_x"))


def pareto_routes(arcs: DataFrame, queries: DataFrame, completions: DataFrame | None = None, rule1: bool = True, rule2: bool = True, bounds: str = "joint", landmarks: DataFrame | None = None, max_rounds: int = 100_000, max_labels: int = 200_000_000) -> Found:
    """The s-t skyline of every query (answers: qid, t, x), without regard to any limit.

    Rule 1 drops a label whose best-case completion is dominated by a route found already; rule 2 drops labels dominated at their node.
    ``bounds``: joint (exact), landmark (triangle inequality over reference nodes) or none.
    """
    spark = arcs.sparkSession
    local_roads = _local_roads(arcs) if rule1 and rule2 and bounds == "joint" else None
    if local_roads is not None:
        found = _found(queries, *local_labels.skylines(local_roads, queries, max_labels))
        return replace(found, answers=found.answers.filter("found").select("qid", "t", "x"))
    if bounds == "joint":
        compl = (cut(joint_bounds(arcs, queries.select(F.col("t").alias("node")))) if completions is None else completions).select("tgt", "node", F.col("tf_t").alias("lb_t"), F.col("of_x").alias("lb_x"))
    elif bounds == "landmark":
        compl = cut(landmark_bounds(landmarks, queries.select(F.col("t").alias("node"))))
    else:
        compl = None
    roads = Side(arcs.select("u", "v", "w", F.col("x").alias("wx")))
    asked = Side(queries.select("qid", F.col("t").alias("goal")))
    known = Side(compl) if compl is not None else None
    parts = rounds_partitions(spark, roads.rows)
    state = cut(queries.select("qid", F.col("s").alias("node"), F.lit(0).cast("long").alias("t"), F.lit(0).cast("long").alias("x"), F.lit(None).cast("long").alias("pred_node"), F.lit(None).cast("long").alias("pred_t"), (F.col("s") != F.col("t")).alias("fresh")).coalesce(parts))
    generated, rounds, live = 0, 0, state.filter("fresh").count()
    while live:
        if rounds >= max_rounds:
            raise RuntimeError(f"{live} labels are still live after {rounds} rounds")
        grown = state.filter("fresh").select("qid", "node", "t", "x").join(roads.ready, F.col("node") == F.col("u"))
        found = grown.select("qid", F.col("v").alias("to"), (F.col("t") + F.col("w")).alias("t"), (F.col("x") + F.col("wx")).alias("x"), F.col("node").alias("pred_node"), F.col("t").alias("pred_t")).join(asked.ready, "qid")
        if known is not None:
            found = found.join(known.ready, (F.col("tgt") == F.col("goal")) & (F.col("to") == known.ready["node"])).drop("tgt", "node")
        else:
            found = found.withColumns({"lb_t": F.lit(0).cast("long"), "lb_x": F.lit(0).cast("long")})
        if rule1:
            front = state.join(asked.ready, "qid").filter("node = goal").groupBy("qid").agg(F.collect_list(F.struct("t", "x")).alias("front"))
            found = found.join(F.broadcast(front) if asked.small else front, "qid", "left")
            t, x = F.col("t") + F.col("lb_t"), F.col("x") + F.col("lb_x")
            beaten = F.exists("front", lambda p: (p["t"] <= t) & (p["x"] <= x) & ((p["t"] < t) | (p["x"] < x)))
            found = found.filter(~F.coalesce(beaten, F.lit(False))).drop("front")
        fresh = found.select("qid", F.col("to").alias("node"), "t", "x", "pred_node", "pred_t", (F.col("to") != F.col("goal")).alias("fresh"))
        both = state.withColumn("fresh", F.lit(False)).unionByName(fresh)
        before, state = state, cut(_keep_pareto(both, parts) if rule2 else both.distinct())
        drop(before)
        live = state.filter("fresh").count()
        generated += live
        rounds += 1
        if generated > max_labels:
            raise RuntimeError(f"more than {max_labels} labels; the skyline search ignores the limit, use the bound-tightening search")
    ends = state.join(asked.ready, "qid").filter("node = goal").select("qid", "t", "x")
    return Found(skyline(ends, "qid"), state, generated, state.count(), rounds)


def from_skyline(front: DataFrame, limits: DataFrame) -> DataFrame:
    """(qid, t, x): of the skyline routes within the limit, the one of least outside time."""
    fits = front.join(limits.select("qid", "limit_t"), "qid").filter("t <= limit_t")
    return fits.groupBy("qid").agg(F.min(F.struct("x", "t")).alias("b")).select("qid", "b.t", "b.x")


def skyline_limits(front: DataFrame, queries: DataFrame) -> DataFrame:
    """(qid, limit_t) of queries (qid, eps_pm): the fastest route of a skyline gives the distance."""
    fastest = front.groupBy("qid").agg(F.min("t").alias("dist"))
    return queries.join(fastest, "qid").select("qid", F.expr("((1000 + eps_pm) * dist) div 1000").alias("limit_t"))


def extremes(queries: DataFrame, completions: DataFrame) -> DataFrame:
    """(qid, tf_t, tf_x, of_x, of_t): the most preferred shortest path (no detour allowed) and the shortest most preferred path (any detour)."""
    return queries.join(completions, (F.col("t") == F.col("tgt")) & (F.col("s") == F.col("node"))).select("qid", "tf_t", "tf_x", "of_x", "of_t")


def extremes_between(arcs: DataFrame, queries: DataFrame) -> DataFrame:
    """As ``extremes``, without completions of all nodes: arcs within ``LOCAL_ARCS`` are searched from s to t in either order of costs."""
    roads = local.Roads.collect(arcs.select("u", "v", pack(F.col("w"), F.col("x")).alias("tf"), pack(F.col("x"), F.col("w")).alias("of")), "tf", "of")
    if roads is None:
        return extremes(queries, cut(joint_bounds(arcs, queries.select(F.col("t").alias("node")))))
    low = F.lit(LABEL_MASK)
    return local.extremes(roads, queries).select("qid", F.shiftright("tf", 31).alias("tf_t"), F.col("tf").bitwiseAND(low).alias("tf_x"), F.shiftright("of", 31).alias("of_x"), F.col("of").bitwiseAND(low).alias("of_t"))
