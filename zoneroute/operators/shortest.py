"""Bulk shortest paths: many sources at once, by rounds of relaxation over DataFrames.

State rows are (src, node, cost, pred, fresh); a round joins the rows that improved with the arcs, takes the least cost of each
(src, node) in one aggregation, and marks what improved again. The state is checkpointed every round; the driver reads one bit.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from zoneroute.operators import local
from zoneroute.storage import STEPS, Arcs, Side, cut, cut_counting, drop, rounds_partitions
from zoneroute.types import pack, packed_sum

STATE = ["src", "node", "cost", "pred"]


def fixpoint(start: DataFrame, step: Callable[[DataFrame, int, int], DataFrame], max_rounds: int = 100_000, steps: int = 1) -> tuple[DataFrame, int]:
    """Applies ``step(state, round, fresh rows)`` until no row is fresh; returns the state and the number of rounds. Each round is written
    and counted in one job, so its lineage is cut; it counts as so many ``steps``. A state that is still in motion after ``max_rounds`` is an error, never an answer."""
    (state, live), rounds = cut_counting(start), 0
    while live:
        if rounds >= max_rounds:
            raise RuntimeError(f"{live} rows still change after {rounds} rounds")
        before = state
        state, live = cut_counting(step(state, rounds, live))
        rounds += steps
        drop(before)
    return state, rounds


def state_partitions(arcs: Arcs, groups: int) -> int:
    """Partitions for a state that may hold every node once for each of so many groups (a node has two or three arcs at least)."""
    return rounds_partitions(arcs.table.sparkSession, max(arcs.rows, groups * max(1, arcs.rows // 3)))


def _merge(state: DataFrame, found: DataFrame, parts: int) -> DataFrame:
    """The least cost of each (src, node); fresh where the new one is less than the old one."""
    return _least(state.select(*STATE, F.col("cost").alias("old")).unionByName(found.select(*STATE, F.lit(None).cast("long").alias("old"))), parts)


def _least(both: DataFrame, parts: int, *carried: str) -> DataFrame:
    least = both.repartition(parts, "src", "node").groupBy("src", "node").agg(F.min("cost").alias("cost"), F.min_by("pred", "cost").alias("pred"), F.min("old").alias("old"), *(F.min(c).alias(c) for c in carried))
    return least.select(*STATE, (F.col("old").isNull() | (F.col("cost") < F.col("old"))).alias("fresh"), *carried)


def _relaxed(side: Arcs, state: DataFrame, live: Column, total: Callable[[Column], Column], keys: list[str]) -> DataFrame:
    """The state's rows (old is their cost) and those found over resident arcs (old is null)."""
    own = F.struct("node", "cost", "pred", F.col("cost").alias("old"))
    return side.fanned(state, "node", live, keys, own, lambda a: F.struct(a["v"].alias("node"), total(a["_w"]).alias("cost"), F.col("node").alias("pred"), F.lit(None).cast("long").alias("old")))


def _total(packed: bool) -> Callable[[Column], Column]:
    """The cost at an arc's head, of the cost at its tail and its weight."""
    if packed:
        return lambda w: packed_sum(F.col("cost"), F.shiftright(w, 31), w.bitwiseAND(F.lit((1 << 31) - 1)))
    return lambda w: F.col("cost") + w


def multi_source(arcs: DataFrame, seeds: DataFrame, weight: str = "w", radius: int | Column | None = None, max_rounds: int = 100_000, keep: Callable[[DataFrame], DataFrame] | None = None, packed: bool = False) -> DataFrame:
    """(src, node, cost, pred): distance of every node from each group of seeds (src, node, cost); ``radius`` cuts off.

    ``keep`` may drop candidates before they are moved (bounds of point-to-point searches). ``packed``: weights are pairs of costs.
    Arcs within ``LOCAL_ARCS`` are searched inside tasks, unless ``keep`` or a bound of rounds is given.
    """
    if keep is None and max_rounds == 100_000 and not isinstance(radius, Column):
        roads = local.Roads.collect(arcs.select("u", "v", F.col(weight).alias("_w")), "_w")
        if roads is not None:
            return local.multi_source(roads, seeds, radius, packed)
    side = Arcs(arcs.select("u", "v", F.col(weight).alias("_w")))
    parts = state_partitions(side, seeds.select("src").distinct().count())
    start = seeds.groupBy("src", "node").agg(F.min("cost").alias("cost")).select("src", "node", "cost", F.lit(None).cast("long").alias("pred"), F.lit(True).alias("fresh")).coalesce(parts)

    total = _total(packed)

    def step(state: DataFrame, _: int, live: int) -> DataFrame:
        if side.resident and keep is None:
            for _ in range(STEPS):
                both = _relaxed(side, state, F.col("fresh"), total, ["src"])
                state = _least(both if radius is None else both.filter(F.col("old").isNotNull() | (F.col("cost") <= radius)), parts)
            return state
        front = side.beside(state.filter("fresh").select("src", "node", "cost"), live, lambda f, a: f["node"] == a["u"])
        found = front.select("src", F.col("v").alias("node"), total(F.col("_w")).alias("cost"), F.col("u").alias("pred"))
        if radius is not None:
            found = found.filter(F.col("cost") <= radius)
        if keep is not None:
            found = keep(found)
        return _merge(state, found, parts)

    state, _ = fixpoint(start, step, max_rounds, STEPS if side.resident and keep is None else 1)
    return state.select(*STATE)


def sssp(arcs: DataFrame, sources: DataFrame, weight: str = "w", **options) -> DataFrame:
    """(src, node, cost, pred) from each node of ``sources`` (column node)."""
    seeds = sources.select(F.col("node").alias("src"), "node", F.lit(0).cast("long").alias("cost")).distinct()
    return multi_source(arcs, seeds, weight, **options)


def lex_sssp(arcs: DataFrame, sources: DataFrame, order: str = "TF") -> DataFrame:
    """(src, node, t, x): the time-first or the outside-first best label of every node; costs run packed in one BIGINT."""
    packed = pack(F.col("w"), F.col("x")) if order == "TF" else pack(F.col("x"), F.col("w"))
    best = sssp(arcs.withColumn("_p", packed), sources, "_p", packed=True)
    first, second = F.shiftright("cost", 31), F.col("cost").bitwiseAND(F.lit((1 << 31) - 1))
    t, x = (first, second) if order == "TF" else (second, first)
    return best.select("src", "node", t.alias("t"), x.alias("x"), "pred")


def p2p(arcs: DataFrame, queries: DataFrame, weight: str = "w", packed: bool = False) -> DataFrame:
    """(qid, cost): one target per query; candidates that don't beat the best arrival of the rounds before are dropped, so finished queries stop."""
    roads = local.Roads.collect(arcs.select("u", "v", F.col(weight).alias("_w")), "_w")
    if roads is not None:
        return local.p2p(roads, queries, packed)
    side = Arcs(arcs.select("u", "v", F.col(weight).alias("_w")))
    ends = Side(queries.select(F.col("qid").alias("src"), F.col("t").alias("goal")))
    parts = state_partitions(side, ends.rows)
    start = queries.select(F.col("qid").alias("src"), F.col("s").alias("node"), F.lit(0).cast("long").alias("cost"), F.lit(None).cast("long").alias("pred"), F.lit(True).alias("fresh")).coalesce(parts)

    total = _total(packed)

    def step(state: DataFrame, _: int, live: int) -> DataFrame:
        best = state.join(ends.ready, "src").filter("node = goal").select("src", F.col("cost").alias("best"))
        if side.resident:
            state = state.join(F.broadcast(best) if ends.small else best, "src", "left")
            for _ in range(STEPS):
                both = _relaxed(side, state, F.col("fresh") & (F.col("best").isNull() | (F.col("cost") < F.col("best"))), total, ["src", "best"])
                state = _least(both.filter("old is not null or best is null or cost < best"), parts, "best")
            return state.drop("best")
        front = state.filter("fresh").join(F.broadcast(best) if ends.small else best, "src", "left").filter("best is null or cost < best").select("src", "node", "cost", "best")
        found = side.beside(front, live, lambda f, a: f["node"] == a["u"]).select("src", F.col("v").alias("node"), total(F.col("_w")).alias("cost"), F.col("u").alias("pred"), "best")
        return _merge(state, found.filter("best is null or cost < best").select(*STATE), parts)

    state, _ = fixpoint(start, step, steps=STEPS if side.resident else 1)
    return state.join(ends.ready, "src").filter("node = goal").select(F.col("src").alias("qid"), "cost")


def bidirectional_p2p(arcs: DataFrame, queries: DataFrame, weight: str = "w") -> DataFrame:
    """(qid, cost): two searches, one backwards; a candidate is dropped if twice its cost exceeds the best meeting, so each covers half the way."""
    forward = arcs.select("u", "v", F.col(weight).alias("_w"))
    both = forward.select(F.lit(0).alias("dir"), "u", "v", "_w").unionByName(forward.select(F.lit(1).alias("dir"), F.col("v").alias("u"), F.col("u").alias("v"), "_w"))
    side = Side(both)
    asked = queries.count()
    parts = rounds_partitions(arcs.sparkSession, max(side.rows, asked * max(1, side.rows // 3)))
    small = asked <= 1_000_000
    seeds = queries.select("qid", F.lit(0).alias("dir"), F.col("s").alias("node")).unionByName(queries.select("qid", F.lit(1).alias("dir"), F.col("t").alias("node")))
    start = seeds.select("qid", "dir", "node", F.lit(0).cast("long").alias("cost"), F.lit(True).alias("fresh")).coalesce(parts)

    def meetings(state: DataFrame) -> DataFrame:
        met = state.groupBy("qid", "node").agg(F.sum("cost").alias("both"), F.count("*").alias("c")).filter("c = 2")
        return met.groupBy("qid").agg(F.min("both").alias("best"))

    def step(state: DataFrame, _: int, live: int) -> DataFrame:
        best = meetings(state)
        live = state.filter("fresh").join(F.broadcast(best) if small else best, "qid", "left").filter("best is null or 2 * cost <= best")
        found = live.join(side.ready, (F.col("node") == F.col("u")) & (live["dir"] == side.ready["dir"])).select("qid", live["dir"], F.col("v").alias("node"), (F.col("cost") + F.col("_w")).alias("cost"))
        merged = state.select("qid", "dir", "node", "cost", F.col("cost").alias("old")).unionByName(found.withColumn("old", F.lit(None).cast("long")))
        least = merged.repartition(parts, "qid", "node").groupBy("qid", "dir", "node").agg(F.min("cost").alias("cost"), F.min("old").alias("old"))
        return least.select("qid", "dir", "node", "cost", (F.col("old").isNull() | (F.col("cost") < F.col("old"))).alias("fresh"))

    state, _ = fixpoint(start, step)
    return meetings(state).select("qid", F.col("best").alias("cost"))


def bucketed_sssp(arcs: DataFrame, sources: DataFrame, delta: int, weight: str = "w") -> DataFrame:
    """As ``sssp``, but a round relaxes only improved rows of the lowest cost bucket (cost div delta), which saves relaxations."""
    side = Side(arcs.select("u", "v", F.col(weight).alias("_w")))
    parts = rounds_partitions(arcs.sparkSession, side.rows)
    start = sources.select(F.col("node").alias("src"), "node", F.lit(0).cast("long").alias("cost"), F.lit(None).cast("long").alias("pred"), F.lit(True).alias("fresh")).distinct().coalesce(parts)

    def step(state: DataFrame, _: int, live: int) -> DataFrame:
        lowest = state.filter("fresh").agg(F.min(F.expr(f"cost div {delta}")).alias("low"))
        marked = state.join(F.broadcast(lowest))  # one row
        now = F.col("fresh") & (F.expr(f"cost div {delta}") == F.col("low"))
        found = marked.filter(now).join(side.ready, F.col("node") == F.col("u")).select("src", F.col("v").alias("node"), (F.col("cost") + F.col("_w")).alias("cost"), F.col("u").alias("pred"), F.lit(None).cast("long").alias("old"), F.lit(False).alias("waits"))
        kept = marked.select(*STATE, F.col("cost").alias("old"), (F.col("fresh") & ~now).alias("waits"))
        both = kept.unionByName(found).repartition(parts, "src", "node")
        least = both.groupBy("src", "node").agg(F.min("cost").alias("cost"), F.min_by("pred", "cost").alias("pred"), F.min("old").alias("old"), F.bool_or("waits").alias("waits"))
        return least.select(*STATE, (F.col("old").isNull() | (F.col("cost") < F.col("old")) | F.col("waits")).alias("fresh"))

    state, _ = fixpoint(start, step)
    return state.select(*STATE)


def recursive_sql_sssp(arcs: DataFrame, source: int, weight: str = "w") -> DataFrame:
    """(node, cost) of every node that the source reaches, as one recursive SQL statement; the network is one row, for small networks.

    Spark allows no aggregate over the rows of a recursion, so a row holds the costs of all nodes by their place and each node takes the least
    of the arcs that enter it. A level relaxes twice as often as the one before; the recursion ends with the level in which no cost falls.
    """
    spark = arcs.sparkSession
    ends = arcs.select("u", "v", F.col(weight).alias("c"))
    # each node's own arc of no cost keeps what it has
    net = cut(spark.sql(f"""
        WITH spots AS (
          SELECT posexplode(array_sort(collect_set(node))) AS (place, node)
          FROM (SELECT u AS node FROM {{ends}} UNION ALL SELECT v FROM {{ends}} UNION ALL SELECT CAST({source} AS BIGINT))
        ), entering AS (
          SELECT h.place, h.node, collect_list(struct(t.place AS tail, CAST(a.c AS BIGINT) AS c)) AS arcs
          FROM (SELECT u, v, c FROM {{ends}} UNION ALL SELECT node, node, 0 FROM spots) a JOIN spots h ON h.node = a.v JOIN spots t ON t.node = a.u
          GROUP BY h.place, h.node
        ) SELECT array_sort(collect_list(struct(place, node, arcs))) AS nodes FROM entering""", ends=ends))
    return spark.sql(f"""
        WITH RECURSIVE reach(costs, steps, moved) AS (
          SELECT transform(nodes, n -> CASE WHEN n.node = {source} THEN CAST(0 AS BIGINT) END), 1, true FROM {{net}}
          UNION ALL
          SELECT least_costs, steps * 2, NOT (least_costs <=> costs) FROM (
            SELECT r.costs, r.steps, aggregate(sequence(1, r.steps), r.costs, (known, i) -> transform(g.nodes, n -> array_min(transform(n.arcs, a -> known[a.tail] + a.c)))) AS least_costs
            FROM reach r CROSS JOIN {{net}} g WHERE r.moved)
        ), ended AS (
          SELECT inline(arrays_zip(g.nodes.node, r.costs)) AS (node, cost) FROM reach r CROSS JOIN {{net}} g WHERE NOT r.moved
        ) SELECT node, cost FROM ended WHERE cost IS NOT NULL""", net=net)
