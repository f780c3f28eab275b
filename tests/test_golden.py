"""The worked example: zones, completions, contraction, overlay, skyline, answers."""

import pytest
from pyspark.sql import functions as F

from zoneroute.operators import bounds, contraction, detour, kernels, network, overlay, paths, zones
from zoneroute.sources.standins import golden, golden_id


@pytest.fixture(scope="module")
def arcs(spark):
    return golden(spark).cache()


@pytest.fixture(scope="module")
def zone(arcs):
    return zones.zones_of(arcs).cache()


def ask(spark, *eps):
    return spark.createDataFrame([(i, golden_id("s"), golden_id("t"), e) for i, e in enumerate(eps)], "qid long, s long, t long, eps_pm int")


def test_zones_and_roles(arcs, zone):
    got = {r["node"]: (r["zone_id"], r["role"]) for r in zone.collect()}
    assert {n for n, (z, _) in got.items() if z == golden_id("a")} == {golden_id(c) for c in "abc"}
    assert {n for n, (z, _) in got.items() if z == golden_id("e")} == {golden_id(c) for c in "eghij"}
    assert [n for n, (_, r) in got.items() if r == "interior"] == [golden_id("j")]
    outside = {r["node"] for r in network.node_roles(arcs).filter("role = 'outside'").collect()}
    assert outside == {golden_id(c) for c in "sdft"}


def test_completions(spark, arcs):
    tf = {"a": (10, 6), "b": (7, 6), "c": (7, 4), "d": (6, 5), "e": (3, 2), "f": (5, 4), "g": (6, 3), "h": (2, 2), "i": (5, 2), "j": (6, 2), "s": (10, 9), "t": (0, 0)}
    of = {"a": (3, 13), "b": (3, 10), "c": (3, 8), "d": (5, 6), "e": (2, 3), "f": (3, 6), "g": (2, 7), "h": (2, 2), "i": (2, 5), "j": (2, 6), "s": (5, 15), "t": (0, 0)}
    got = {r["node"]: r for r in bounds.joint_bounds(arcs, ask(spark, 0).select(F.col("t").alias("node"))).collect()}
    for name, pair in tf.items():
        r = got[golden_id(name)]
        assert (r["tf_t"], r["tf_x"]) == pair and (r["of_x"], r["of_t"]) == of[name]


def test_contracted_arcs(arcs, zone):
    g = golden_id
    got = {(r["cu"], r["cv"]): r["w"] for r in contraction.contract(arcs, zone).collect()}
    z1, z2 = g("a"), g("e")
    want = {(g("s"), z1): 2, (g("s"), g("d")): 4, (g("d"), z2): 3, (z1, g("f")): 2, (z1, z2): 1, (g("f"), z2): 1, (z2, g("t")): 2, (g("d"), g("t")): 6}
    assert got == want | {(b, a): w for (a, b), w in want.items()}


def test_least_outside_by_every_method(spark, arcs, zone):
    q = ask(spark, 0)
    assert contraction.zero_weight(arcs, q).first()["x"] == 5
    carcs = contraction.contract(arcs, zone).cache()
    assert contraction.contracted(carcs, zone, q).first()["x"] == 5
    route = contraction.expand(carcs, arcs, zone, q)
    label = paths.path_label(route, arcs, "qid").first()
    assert label["connected"] and label["x"] == 5
    edges = {(r["zu"], r["zv"]): r["w"] for r in overlay.build_overlay(arcs, zone).collect()}
    assert edges == {(golden_id("a"), golden_id("e")): 1, (golden_id("e"), golden_id("a")): 1}
    assert overlay.overlay_paths(overlay.build_overlay(arcs, zone), arcs, zone, q).first()["x"] == 5


def test_bounded_detour(spark, arcs):
    want = {0: (10, 9), 300: (13, 7), 400: (14, 6), 500: (15, 5), 1_000_000: (15, 5)}
    q = ask(spark, *want)
    for settle in (True, False):
        found = detour.bound_tightening_search(arcs, q, settle=settle).answers.orderBy("qid").collect()
        assert [(r["t"], r["x"]) for r in found] == list(want.values())
    net = kernels.Network.collect(arcs)
    for method in ("btls", "pls"):
        got = kernels.run_queries(net, q, method, 2).orderBy("qid").collect()
        assert [(r["t"], r["x"]) for r in got] == list(want.values())


def test_skyline(spark, arcs):
    front = detour.pareto_routes(arcs, ask(spark, 0)).answers.orderBy("t").collect()
    assert [(r["t"], r["x"]) for r in front] == [(10, 9), (12, 8), (13, 7), (14, 6), (15, 5)]


def test_kernel_follows_the_published_trace(arcs):
    net = kernels.Network.collect(arcs)
    t, x, dist, labels, path = kernels.bounded_detour(net, net.place(golden_id("s")), net.place(golden_id("t")), 300)
    assert (t, x, dist) == (13, 7, 10)
    assert [int(net.ids[n]) for n in path] == [golden_id(c) for c in "sabfiht"]
    # s a b f i h t; d comes after a, whose completion has lowered the bound to 8, and 4 + 5 exceeds it
    assert labels == 7
