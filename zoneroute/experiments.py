"""The published experiments on the stand-in networks: methods, parameters and measures; seconds only where asked for.

Counters reproduce the reported behaviour without a clock: sizes of offline results, nodes settled and labels made per query.
"""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from zoneroute import workloads
from zoneroute.operators import contraction, hierarchy, kernels, overlay, zones
from zoneroute.sources import standins
from zoneroute.storage import cut


def ball_setting(spark: SparkSession, sf_dir: str, count: int, radius: int, network: str = "customer", blocks: int = 1024) -> DataFrame:
    """Marked arcs of one setting: so many zones of a radius, on the smaller (customer) or the larger (orders) road network."""
    arcs = standins.road_small(spark, sf_dir) if network == "customer" else standins.road_large(spark, sf_dir)
    return cut(zones.ball_network(arcs, standins.road_nodes(spark, sf_dir, network), count, radius, blocks))


def asked(spark: SparkSession, sf_dir: str, count: int, eps_pm: int = workloads.DEFAULT_EPS, network: str = "customer") -> DataFrame:
    n = standins.table(spark, sf_dir, network).count()
    return workloads.random_queries(spark, n, count, eps_pm=eps_pm)


def preparation(arcs: DataFrame, hierarchies: bool = False) -> list[tuple[str, float, int]]:
    """(method, seconds, rows of the offline result) of contraction and overlay, with hierarchies if asked for."""
    out = []
    begin = time.perf_counter()
    z = cut(zones.zones_of(arcs))
    carcs = cut(contraction.contract(arcs, z))
    out.append(("contraction", time.perf_counter() - begin, carcs.count()))
    if hierarchies:
        begin_ch = time.perf_counter()
        ch = hierarchy.build_hierarchy(carcs.select(F.col("cu").alias("u"), F.col("cv").alias("v"), "w"))
        out.append(("contraction with hierarchy", out[0][1] + time.perf_counter() - begin_ch, ch.arcs.count()))
    begin = time.perf_counter()
    over = cut(overlay.build_overlay(arcs, z))
    out.append(("overlay", time.perf_counter() - begin, over.count()))
    return out


def least_outside_work(arcs: DataFrame, queries: DataFrame) -> DataFrame:
    """(method, answered, sum_x, work): nodes settled by the search on the contracted and on the full network."""
    z = cut(zones.zones_of(arcs))
    carcs = contraction.contract(arcs, z)
    shaped = carcs.select(F.col("cu").alias("u"), F.col("cv").alias("v"), "w", F.col("w").alias("x"))
    lifted = contraction.lift_queries(queries, z).withColumn("eps_pm", F.lit(0))
    small = kernels.run_queries(kernels.Network.collect(shaped), lifted, "lop")
    full = kernels.run_queries(kernels.Network.collect(arcs), queries, "lop")
    tag = lambda df, name: df.filter("found").agg(F.count("*").alias("answered"), F.sum(F.coalesce("x", F.lit(0))).alias("sum_x"), F.sum("labels").alias("work")).select(F.lit(name).alias("method"), "answered", "sum_x", "work")
    return tag(small, "contracted").unionByName(tag(full, "full network"))


def least_outside_methods(arcs: DataFrame, queries: DataFrame) -> DataFrame:
    """(method, answered, sum_x, offline_s, online_s) of the four published methods: contraction and overlay, each without and with a hierarchy."""
    rows, clock = [], time.perf_counter
    asked = cut(queries)
    z = cut(zones.zones_of(arcs))

    def run(name: str, prepare, answer) -> None:
        begin = clock()
        made = prepare()
        ready = clock()
        row = answer(made).agg(F.count("*").alias("n"), F.sum("x").alias("x")).first()
        rows.append((name, row["n"], row["x"] or 0, ready - begin, clock() - ready))

    def hubs(df: DataFrame) -> hierarchy.Hierarchy:
        return hierarchy.build_hierarchy(df)

    def by_hubs(ch: hierarchy.Hierarchy) -> DataFrame:
        lifted = cut(contraction.lift_queries(asked, z))
        labels = cut(hierarchy.hub_labels(ch, lifted.select(F.explode(F.array("s", "t")).alias("node"))))
        return hierarchy.hub_query(labels, lifted).select("qid", F.col("cost").alias("x"))

    def labelled() -> tuple:
        ch = hubs(arcs.select("u", "v", "w"))
        return ch, cut(overlay.zone_labels(ch, z))

    run("contraction", lambda: cut(contraction.contract(arcs, z)), lambda carcs: contraction.contracted(carcs, z, asked))
    run("contraction with hierarchy", lambda: hubs(contraction.contract(arcs, z).select(F.col("cu").alias("u"), F.col("cv").alias("v"), "w")), by_hubs)
    run("overlay", lambda: cut(overlay.build_overlay(arcs, z)), lambda over: overlay.overlay_paths(over, arcs, z, asked))
    run("overlay with hierarchy", labelled, lambda made: overlay.overlay_paths_by_hierarchy(made[0], made[1], z, asked))
    return arcs.sparkSession.createDataFrame(rows, "method string, answered long, sum_x long, offline_s double, online_s double")


def bounded_detour_work(arcs: DataFrame, queries: DataFrame, methods: tuple[str, ...] = ("btls", "pls")) -> DataFrame:
    """(method, answered, sum_t, sum_x, labels, seconds) of the bound-tightening and the skyline search."""
    net = kernels.Network.collect(arcs)
    out = None
    for method in methods:
        found = kernels.run_queries(net, queries, method).filter("found")
        row = found.agg(F.count("*").alias("answered"), F.sum("t").alias("sum_t"), F.sum("x").alias("sum_x"), F.sum("labels").alias("labels"), F.sum("seconds").alias("seconds")).select(F.lit(method).alias("method"), "answered", "sum_t", "sum_x", "labels", "seconds")
        out = row if out is None else out.unionByName(row)
    return out


def sweep(spark: SparkSession, sf_dir: str, settings: list[tuple[int, int, int]], queries: int, what: str, blocks: int) -> DataFrame:
    """One experiment over settings (zones, radius, eps_pm). ``what``: prep, lop or bdp."""
    out = None
    for count, radius, eps in settings:
        arcs = ball_setting(spark, sf_dir, count, radius, blocks=blocks)
        if what == "prep":
            rows = [(name, size) for name, _, size in preparation(arcs)]
            part = spark.createDataFrame(rows, "method string, size long")
        elif what == "lop":
            part = least_outside_work(arcs, asked(spark, sf_dir, queries))
        else:
            part = bounded_detour_work(arcs, asked(spark, sf_dir, queries, eps)).drop("seconds")
        part = cut(part.select(F.lit(count).alias("zones"), F.lit(radius).alias("radius"), F.lit(eps).alias("eps_pm"), "*"))
        out = part if out is None else out.unionByName(part)
    return out
