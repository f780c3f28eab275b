"""Lower bounds towards a target: time-first (TF) and outside-first (OF) completions of every node."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from zoneroute.operators import local
from zoneroute.operators.network import reverse
from zoneroute.operators.shortest import fixpoint, lex_sssp, sssp, state_partitions
from zoneroute.storage import STEPS, Arcs, Side, cut
from zoneroute.types import LABEL_MASK, pack, packed_sum

COMPLETIONS = ["tgt", "node", "tf_t", "tf_x", "of_x", "of_t"]


def _unpacked(state: DataFrame) -> DataFrame:
    mask = F.lit(LABEL_MASK)
    return state.select("tgt", "node", F.shiftright("tf", 31).alias("tf_t"), F.col("tf").bitwiseAND(mask).alias("tf_x"), F.shiftright("of", 31).alias("of_x"), F.col("of").bitwiseAND(mask).alias("of_t"))


def joint_bounds(arcs: DataFrame, targets: DataFrame, limits: DataFrame | None = None) -> DataFrame:
    """(tgt, node, tf_t, tf_x, of_x, of_t): both completions in one traversal against the arcs; one shuffle a round.

    ``targets``: column node. ``limits`` (tgt, limit_t): nodes that can't be reached backwards within the limit are left out.
    """
    roads = local.Roads.collect(arcs.select(F.col("v").alias("u"), F.col("u").alias("v"), pack(F.col("w"), F.col("x")).alias("tf"), pack(F.col("x"), F.col("w")).alias("of")), "tf", "of")
    if roads is not None:
        asked = targets.select(F.col("node").alias("tgt")).distinct()
        caps = limits.groupBy("tgt").agg(F.max("limit_t").alias("cap")) if limits is not None else None
        # a target without a limit has no query that reaches it: only itself is within
        asked = asked.withColumn("cap", F.lit(None).cast("long")) if caps is None else asked.join(caps, "tgt", "left").select("tgt", F.coalesce("cap", F.lit(0).cast("long")).alias("cap"))
        return _unpacked(local.completions(roads, asked))
    side = Arcs(arcs.select(F.col("v").alias("from"), F.col("u").alias("to"), "w", "x"))
    parts = state_partitions(side, targets.distinct().count())
    start = targets.select(F.col("node").alias("tgt"), "node").distinct().select("tgt", "node", F.lit(0).cast("long").alias("tf"), F.lit(0).cast("long").alias("of"), F.lit(True).alias("fresh")).coalesce(parts)
    cap = Side(limits.groupBy("tgt").agg(F.max("limit_t").alias("cap"))) if limits is not None else None

    long = F.lit(None).cast("long")
    own = F.struct("node", "tf", "of", F.col("tf").alias("old_tf"), F.col("of").alias("old_of"))

    def grown(a: Column) -> Column:
        return F.struct(a["to"].alias("node"), packed_sum(F.col("tf"), a["w"], a["x"]).alias("tf"), packed_sum(F.col("of"), a["x"], a["w"]).alias("of"), long.alias("old_tf"), long.alias("old_of"))

    def least_of(both: DataFrame) -> DataFrame:
        least = both.repartition(parts, "tgt", "node").groupBy("tgt", "node").agg(*(F.min(c).alias(c) for c in ("tf", "of", "old_tf", "old_of")))
        return least.select("tgt", "node", "tf", "of", (F.col("old_tf").isNull() | (F.col("tf") < F.col("old_tf")) | (F.col("of") < F.col("old_of"))).alias("fresh"))

    def step(state: DataFrame, _: int, live: int) -> DataFrame:
        if side.resident:
            for _ in range(STEPS):
                both = side.fanned(state, "node", F.col("fresh"), ["tgt"], own, grown)
                if cap is not None:
                    both = both.join(cap.ready, "tgt", "left").filter(F.col("old_tf").isNotNull() | (F.shiftright("tf", 31) <= F.col("cap"))).drop("cap")
                state = least_of(both)
            return state
        met = side.beside(state.filter("fresh").select("tgt", "node", "tf", "of"), live, lambda f, a: f["node"] == a["from"])
        found = met.select("tgt", F.col("to").alias("node"), packed_sum(F.col("tf"), F.col("w"), F.col("x")).alias("tf"), packed_sum(F.col("of"), F.col("x"), F.col("w")).alias("of"))
        if cap is not None:
            found = found.join(cap.ready, "tgt").filter(F.shiftright("tf", 31) <= F.col("cap")).drop("cap")
        both = state.select("tgt", "node", "tf", "of", F.col("tf").alias("old_tf"), F.col("of").alias("old_of")).unionByName(found, allowMissingColumns=True)
        return least_of(both)

    state, _ = fixpoint(start, step, steps=STEPS if side.resident else 1)
    return _unpacked(state)


def two_sweeps(arcs: DataFrame, targets: DataFrame) -> DataFrame:
    """As ``joint_bounds``, by two independent searches."""
    back = reverse(arcs)
    tf = lex_sssp(back, targets, "TF").select(F.col("src").alias("tgt"), "node", F.col("t").alias("tf_t"), F.col("x").alias("tf_x"))
    of = lex_sssp(back, targets, "OF").select(F.col("src").alias("tgt"), "node", F.col("x").alias("of_x"), F.col("t").alias("of_t"))
    return tf.join(of, ["tgt", "node"]).select(*COMPLETIONS)


def landmark_tables(arcs: DataFrame, landmarks: DataFrame) -> DataFrame:
    """(ref, node, dt, dx): distances of both costs from each reference node (undirected arcs)."""
    t = sssp(arcs, landmarks, "w").select(F.col("src").alias("ref"), "node", F.col("cost").alias("dt"))
    x = sssp(arcs, landmarks, "x").select(F.col("src").alias("ref"), "node", F.col("cost").alias("dx"))
    return cut(t.join(x, ["ref", "node"]))


def landmark_bounds(tables: DataFrame, targets: DataFrame) -> DataFrame:
    """(tgt, node, lb_t, lb_x): the triangle inequality over precomputed distances."""
    a, b = tables.alias("a"), tables.join(targets.select(F.col("node").alias("tgt")).distinct(), F.col("node") == F.col("tgt")).alias("b")
    joined = a.join(F.broadcast(b) if targets.count() <= 100_000 else b, F.col("a.ref") == F.col("b.ref"))
    return joined.groupBy(F.col("b.tgt").alias("tgt"), F.col("a.node").alias("node")).agg(F.max(F.abs(F.col("a.dt") - F.col("b.dt"))).alias("lb_t"), F.max(F.abs(F.col("a.dx") - F.col("b.dx"))).alias("lb_x"))


def resolve_limits(queries: DataFrame, completions: DataFrame, mode: str = "relative") -> DataFrame:
    """(qid, s, t, dist, limit_t, bound_x): distance, time limit and first bound of each query; unreachable queries have no row.

    ``relative``: limit = floor((1000 + eps_pm) * dist / 1000); ``absolute``: limit = dist + slack.
    """
    ends = queries.join(completions.select(F.col("tgt").alias("_t"), F.col("node").alias("_s"), "tf_t", "tf_x"), (F.col("t") == F.col("_t")) & (F.col("s") == F.col("_s")))
    limit = F.expr("((1000 + eps_pm) * tf_t) div 1000") if mode == "relative" else F.col("tf_t") + F.col("slack")
    return ends.select("qid", "s", "t", F.col("tf_t").alias("dist"), limit.cast("long").alias("limit_t"), F.col("tf_x").alias("bound_x"))


def is_near_shortest(t, dist, eps_pm):
    return t * 1000 <= (1000 + eps_pm) * dist
