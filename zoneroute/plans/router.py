"""The user's entry: a network with zones, and batches of queries against it."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from zoneroute.operators import bounds, contraction, detour, hierarchy, kernels, overlay, zones
from zoneroute.plans.choose import Choice, choose
from zoneroute.storage import cut
from zoneroute.types import ARCS, assert_schema


class Router:
    """Answers least-outside and bounded-detour batches over arcs (u, v, w, is_pref, x); offline results are made once."""

    def __init__(self, arcs: DataFrame, repeated: bool = False):
        """``repeated``: many batches will be asked, so hub labels pay."""
        self.repeated = repeated
        self.arcs = cut(assert_schema(arcs, ARCS).select("u", "v", "w", "is_pref", "x"))
        self.size = self.arcs.count()
        self._made: dict = {}
        self.last: Choice | None = None

    def _once(self, name: str, make):
        if name not in self._made:
            self._made[name] = make()
        return self._made[name]

    @property
    def zones(self) -> DataFrame:
        return self._once("zones", lambda: cut(zones.zones_of(self.arcs)))

    @property
    def contracted(self) -> DataFrame:
        return self._once("contracted", lambda: cut(contraction.contract(self.arcs, self.zones)))

    @property
    def overlay(self) -> DataFrame:
        return self._once("overlay", lambda: cut(overlay.build_overlay(self.arcs, self.zones)))

    @property
    def hierarchy(self) -> hierarchy.Hierarchy:
        return self._once("hierarchy", lambda: hierarchy.build_hierarchy(self.contracted.select(F.col("cu").alias("u"), F.col("cv").alias("v"), "w")))

    @property
    def network(self) -> kernels.Network:
        return self._once("network", lambda: kernels.Network.collect(self.arcs))

    def least_outside(self, queries: DataFrame, method: str | None = None) -> DataFrame:
        """(qid, x). Methods: contracted, contracted hub labels, overlay, zero weight, query parallel."""
        self.last = Choice(method, "as asked") if method else choose(self.size, queries.count(), None, self.repeated)
        name = self.last.method
        if name == "contracted hub labels":
            lifted = cut(contraction.lift_queries(queries, self.zones))
            labels = hierarchy.hub_labels(self.hierarchy, lifted.select(F.explode(F.array("s", "t")).alias("node")))
            return hierarchy.hub_query(cut(labels), lifted).select("qid", F.col("cost").alias("x"))
        if name == "overlay":
            return overlay.overlay_paths(self.overlay, self.arcs, self.zones, queries)
        if name == "zero weight":
            return contraction.zero_weight(self.arcs, queries)
        if name == "query parallel":
            return kernels.run_queries(self.network, queries.withColumn("eps_pm", F.lit(0)), "lop").filter("found").select("qid", "x")
        return contraction.contracted(self.contracted, self.zones, queries)

    def bounded_detour(self, queries: DataFrame, eps_pm: int | None = None, method: str | None = None) -> DataFrame:
        """(qid, found, t, x, dist). Methods: query parallel, bulk, skyline, time-first."""
        asked = queries if eps_pm is None else queries.withColumn("eps_pm", F.lit(eps_pm).cast("int"))
        self.last = Choice(method, "as asked") if method else choose(self.size, queries.count(), eps_pm if eps_pm is not None else 1)
        name = self.last.method
        if name == "query parallel":
            return kernels.run_queries(self.network, asked, "btls").select("qid", "found", "t", "x", "dist")
        compl = cut(bounds.joint_bounds(self.arcs, asked.select(F.col("t").alias("node"))))
        if name in ("contracted", "contracted hub labels"):  # any detour
            ends = detour.extremes(asked, compl).select("qid", F.lit(True).alias("found"), F.col("of_t").alias("t"), F.col("of_x").alias("x"), F.col("tf_t").alias("dist"))
        elif name == "time-first":
            ends = detour.extremes(asked, compl).select("qid", F.lit(True).alias("found"), F.col("tf_t").alias("t"), F.col("tf_x").alias("x"), F.col("tf_t").alias("dist"))
        elif name == "skyline":
            limits = bounds.resolve_limits(asked, compl)
            best = detour.from_skyline(detour.pareto_routes(self.arcs, asked, compl).answers, limits)
            ends = best.join(limits.select("qid", "dist"), "qid").select("qid", F.lit(True).alias("found"), "t", "x", "dist")
        else:
            return detour.bound_tightening_search(self.arcs, asked, compl).answers
        return asked.select("qid").join(ends, "qid", "left").withColumn("found", F.coalesce("found", F.lit(False)))

    def explain(self) -> str:
        return f"{self.last.method}: {self.last.reason}" if self.last else "no batch has run"
