"""Equality between methods, metamorphic rules and edge cases on random small networks."""

import random

import pytest
from pyspark.sql import functions as F

from zoneroute.operators import bounds, contraction, detour, hierarchy, kernels, network, overlay, shortest, skyline, zones
from zoneroute.plans.choose import choose
from zoneroute.plans.router import Router


def net(spark, seed, n=12, m=22):
    rng = random.Random(seed)
    rows = {}
    for _ in range(m):
        u, v = rng.randrange(n), rng.randrange(n)
        if u != v:
            rows[min(u, v), max(u, v)] = (rng.randint(1, 9), rng.random() < 0.4)
    edges = spark.createDataFrame([(u, v, w, p) for (u, v), (w, p) in rows.items()], "u long, v long, w long, p boolean")
    return network.mark_preferred(network.build_arcs(edges), edges.filter("p")).cache()


def pairs(spark, count=6, n=12, eps=300):
    return spark.createDataFrame([(i, (i * 5) % n, (i * 7 + 3) % n, eps) for i in range(count)], "qid long, s long, t long, eps_pm int").filter("s <> t")


@pytest.mark.parametrize("seed", [1, 2])
def test_least_outside_methods_agree(spark, seed):
    arcs, q = net(spark, seed), pairs(spark)
    z = zones.zones_of(arcs).cache()
    carcs = contraction.contract(arcs, z).cache()
    want = {r["qid"]: r["x"] for r in contraction.zero_weight(arcs, q).collect()}
    assert {r["qid"]: r["x"] for r in contraction.contracted(carcs, z, q).collect()} == want
    router = Router(arcs)
    for method in ("overlay", "contracted hub labels", "query parallel"):
        assert {r["qid"]: r["x"] for r in router.least_outside(q, method).collect()} == want


def test_bulk_and_kernel_agree_and_detour_is_monotone(spark):
    arcs = net(spark, 5)
    worst = {}
    for eps in (0, 200, 600):
        q = pairs(spark, eps=eps)
        bulk = {r["qid"]: (r["t"], r["x"]) for r in detour.bound_tightening_search(arcs, q).answers.collect()}
        fast = {r["qid"]: (r["t"], r["x"]) for r in kernels.run_queries(kernels.Network.collect(arcs), q, "btls", 2).collect()}
        assert bulk == fast
        for k, (_, x) in bulk.items():
            if x is not None:
                assert x <= worst.get(k, x)
                worst[k] = x


def test_rules_do_not_change_answers(spark):
    arcs, q = net(spark, 9), pairs(spark, 4)
    base = detour.bound_tightening_search(arcs, q)
    plain = detour.bound_tightening_search(arcs, q, rules=frozenset({"time", "dom"}), settle=False)
    assert sorted(map(tuple, base.answers.collect())) == sorted(map(tuple, plain.answers.collect()))
    assert base.generated <= plain.generated


def test_maintenance_equals_rebuild(spark):
    arcs = net(spark, 3)
    z = zones.zones_of(arcs).cache()
    carcs = contraction.contract(arcs, z).cache()
    changes = arcs.filter("u < v and (u + v) % 3 = 0").select("u", "v", (~F.col("is_pref")).alias("is_pref"))
    new_arcs, new_zones, new_carcs = contraction.apply_zone_changes(carcs, arcs, z, changes)
    want = contraction.contract(new_arcs, zones.zones_of(new_arcs))
    assert sorted(map(tuple, new_carcs.select("cu", "cv", "w").collect())) == sorted(map(tuple, want.select("cu", "cv", "w").collect()))


def test_hierarchy_distances(spark):
    arcs, q = net(spark, 4, 20, 40), pairs(spark, 8, 20)
    ch = hierarchy.build_hierarchy(arcs, core=3)
    labels = hierarchy.hub_labels(ch, q.select(F.explode(F.array("s", "t")).alias("node")))
    got = {r["qid"]: r["cost"] for r in hierarchy.hub_query(labels, q).collect()}
    assert got == {r["qid"]: r["cost"] for r in shortest.p2p(arcs, q).collect()}


def test_strong_components(spark):
    arcs = spark.createDataFrame([(1, 2), (2, 3), (3, 1), (3, 4), (4, 5), (5, 4), (6, 1)], "u long, v long")
    got = {r["node"]: r["zone_id"] for r in zones.strong_components(arcs).collect()}
    assert got == {1: 1, 2: 1, 3: 1, 4: 4, 5: 4, 6: 6}


def test_skyline_forms_agree(spark):
    rows = spark.createDataFrame([(i % 3, (i * 37) % 50, (i * 53) % 47) for i in range(200)], "k long, t long, x long").distinct()
    a = sorted(map(tuple, skyline.skyline(rows, "k").collect()))
    b = sorted(map(tuple, skyline.skyline_two_phase(rows, "k").select("k", "t", "x").collect()))
    c = rows.groupBy("k").agg(skyline.skyline_array(F.collect_list(F.struct("t", "x"))).alias("s")).select("k", F.explode("s").alias("p")).select("k", "p.t", "p.x")
    assert a == b == sorted(map(tuple, c.collect()))


def test_unreachable_and_same_end(spark):
    arcs = net(spark, 1)
    q = spark.createDataFrame([(0, 0, 99, 300)], "qid long, s long, t long, eps_pm int")
    assert not detour.bound_tightening_search(arcs, q).answers.first()["found"]
    assert not kernels.run_queries(kernels.Network.collect(arcs), q, "btls", 1).first()["found"]


def test_choice():
    assert choose(100, 10, 0).method == "time-first"
    assert choose(100, 10, 300).method == "query parallel"
    assert choose(10**9, 10, 300).method == "bulk"
    assert choose(100, 10, None, repeated=True).method == "contracted hub labels"


def test_relaxation_plan(spark):
    """One exchange and hash aggregation for a relaxation; arcs within the bound are broadcast."""
    arcs = spark.createDataFrame([(1, 2, 5)], "u long, v long, w long")
    state = spark.createDataFrame([(1, 1, 0, None, True)], "src long, node long, cost long, pred long, fresh boolean")
    found = state.filter("fresh").join(F.broadcast(arcs), F.col("node") == F.col("u")).select("src", F.col("v").alias("node"), (F.col("cost") + F.col("w")).alias("cost"), F.col("u").alias("pred"))
    plan = shortest._merge(state, found, 4)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange hashpartitioning") == 1 and "HashAggregate" in plan and "Cartesian" not in plan


def test_recursive_sql_equals_rounds(spark):
    arcs = net(spark, 3)
    for source in (0, 7, 10**6):  # the last one has no arcs
        want = shortest.sssp(arcs, spark.createDataFrame([(source,)], "node long")).select("node", "cost")
        assert sorted(shortest.recursive_sql_sssp(arcs, source).collect()) == sorted(want.collect())


def test_unfinished_rounds_raise(spark):
    arcs = spark.createDataFrame([(i, i + 1, 1, False, 1) for i in range(6)], "u long, v long, w long, is_pref boolean, x long")
    start = spark.createDataFrame([(0,)], "node long")
    with pytest.raises(RuntimeError):
        shortest.sssp(arcs, start, max_rounds=2)
    with pytest.raises(RuntimeError):
        zones.components(arcs.select("u", "v"), limit=1)
    with pytest.raises(RuntimeError):
        detour.enumerate_paths(arcs, spark.createDataFrame([(0, 0, 6, 0)], "qid long, s long, t long, eps_pm int"), max_hops=3)


def test_costs_that_do_not_fit_a_label_raise(spark):
    heavy = 2**30
    arcs = spark.createDataFrame([(i, i + 1, heavy, False, heavy) for i in range(3)], "u long, v long, w long, is_pref boolean, x long")
    with pytest.raises(Exception, match="scale the weights down"):
        shortest.lex_sssp(arcs, spark.createDataFrame([(0,)], "node long")).collect()


def test_rounds_beyond_resident_arcs_agree(spark, monkeypatch):
    """The frontier travels to the arcs, or both are joined freely: the same distances."""
    from zoneroute import storage

    arcs, q = net(spark, 6, 20, 40), pairs(spark, 6, 20)
    want = sorted(map(tuple, shortest.p2p(arcs, q).collect()))
    for resident, frontier in ((0, 200_000), (0, 0)):
        monkeypatch.setattr(storage, "RESIDENT_ROWS", resident)
        monkeypatch.setattr(storage, "FRONTIER_ROWS", frontier)
        assert sorted(map(tuple, shortest.p2p(arcs, q).collect())) == want


def test_refreshed_overlay_drops_edges_that_have_none_back(spark):
    """Zone 1 has an edge to zone 5 by node 6, zone 5 none back, as zone 3 lies on its shorter way; then node 6 leaves zone 5."""
    edges = [(1, 2, 1, True), (3, 4, 1, True), (5, 7, 1, True), (5, 6, 10, True), (1, 3, 1, False), (3, 5, 1, False), (1, 6, 5, False)]
    edges = spark.createDataFrame(edges, "u long, v long, w long, p boolean")
    arcs = network.mark_preferred(network.build_arcs(edges), edges.filter("p")).cache()
    z = zones.zones_of(arcs).cache()
    before = overlay.build_overlay(arcs, z)
    assert {(r["zu"], r["zv"]) for r in before.collect()} >= {(1, 5)} and (5, 1) not in {(r["zu"], r["zv"]) for r in before.collect()}
    changes = spark.createDataFrame([(5, 6, False)], "u long, v long, is_pref boolean")
    new_arcs, now, _ = contraction.apply_zone_changes(contraction.contract(arcs, z), arcs, z, changes)
    now = now.select("node", "zone_id").join(network.node_roles(new_arcs), "node").select("node", "zone_id", "role").cache()
    got = overlay.refresh_overlay(before, new_arcs, now, overlay.changed_zones(z, now, changes))
    assert sorted(map(tuple, got.select("zu", "zv", "w").collect())) == sorted(map(tuple, overlay.build_overlay(new_arcs, now).collect()))


@pytest.mark.parametrize("seed", [3])
def test_searches_inside_tasks_equal_rounds(spark, monkeypatch, seed):
    from zoneroute import storage

    arcs, q = net(spark, seed, 25, 40), pairs(spark, 6, 25)
    z = zones.zones_of(arcs).cache()
    targets = q.select(F.col("t").alias("node"))

    def everything():
        over = overlay.build_overlay(arcs, z)
        frames = [
            shortest.sssp(arcs, targets).select("src", "node", "cost"), shortest.sssp(arcs, targets, "x", radius=9).select("src", "node", "cost"), shortest.p2p(arcs, q), shortest.lex_sssp(arcs, targets, "OF").drop("pred"),
            bounds.joint_bounds(arcs, targets), over, overlay.build_overlay(arcs, z, dense=True), overlay.overlay_paths(over, arcs, z, q), overlay.overlay_paths(over, arcs, z, q, "separate"),
        ]
        return [sorted(map(tuple, f.select(*sorted(f.columns)).collect())) for f in frames]

    inside = everything()
    monkeypatch.setattr(storage, "LOCAL_ARCS", 0)
    assert inside == everything()


def test_label_searches_inside_tasks_agree_with_rounds(spark, monkeypatch):
    arcs = net(spark, 1, 15, 24)
    q = pairs(spark, 3, 15).withColumn("slack", F.lit(4).cast("long")).unionByName(spark.createDataFrame([(90, 3, 3, 300, 4), (91, 500, 500, 300, 4), (92, 3, 500, 300, 4)], "qid long, s long, t long, eps_pm int, slack long"))

    from zoneroute import storage

    def everything():
        found = [detour.bound_tightening_search(arcs, q, **o) for o in ({}, {"mode": "absolute", "settle": False})]
        return [sorted(map(tuple, f.answers.select("qid", "found", "t", "x", "dist").collect())) for f in found] + [sorted(map(tuple, detour.pareto_routes(arcs, q).answers.select("qid", "t", "x").collect()))]

    inside = everything()
    monkeypatch.setattr(storage, "LOCAL_ARCS", 0)
    assert inside == everything()


def test_bounded_detour_on_a_wide_grid_writes_no_rounds(spark, monkeypatch):
    """Rounds took a write for every hop of the longest route: some 60 here."""

    def refuse(_):
        raise AssertionError("a round was written")

    monkeypatch.setattr(detour, "cut", refuse)
    side = 30
    at = [(i, j) for i in range(side) for j in range(side)]
    edges = [(i * side + j, k * side + m, 1 + (3 * i + 5 * j) % 9, (i + j) % 3 == 0) for i, j in at for k, m in ((i + 1, j), (i, j + 1)) if k < side and m < side]
    arcs = spark.createDataFrame([(a, b, w, p, 0 if p else w) for u, v, w, p in edges for a, b in ((u, v), (v, u))], "u long, v long, w long, is_pref boolean, x long")
    q = spark.createDataFrame([(0, 0, side * side - 1, 300)], "qid long, s long, t long, eps_pm int")
    found = detour.bound_tightening_search(arcs, q)
    labels = found.labels.filter("pred_node is null").select("node", "t", "x").collect()
    assert [tuple(r) for r in labels] == [(0, 0, 0)]
    got = found.answers.first()
    want = kernels.run_queries(kernels.Network.collect(arcs), q, "btls", 1).first()
    assert (got["t"], got["x"], got["dist"]) == (want["t"], want["x"], want["dist"])


def test_criteria_need_no_network_of_lists(spark, tiny, monkeypatch):
    import __spark_entry__ as entry

    def refuse(*_):
        raise AssertionError("the network was made into lists")

    monkeypatch.setattr(kernels.Network, "of", refuse)
    found = entry.queries()["bdp_criteria"](spark, tiny).collect()
    at = {(r["qid"], r["criterion"]): (r["t"], r["x"]) for r in found}
    assert at and all(at[q, "shortest"][0] <= at[q, "bounded"][0] and at[q, "least outside"][1] <= at[q, "bounded"][1] <= at[q, "shortest"][1] for q, _ in at)


def test_criteria_make_no_completions_of_all_nodes(spark, tiny, monkeypatch):
    """They were made for every node of the network, for the ends of six queries."""
    import __spark_entry__ as entry
    from zoneroute.queries import routing

    def refuse(*_):
        raise AssertionError("completions of all nodes were made")

    monkeypatch.setattr(routing, "_bounds", refuse)
    assert entry.queries()["bdp_criteria"](spark, tiny).count()


def test_extremes_between_ends_equal_completions(spark, monkeypatch):
    from zoneroute import storage

    arcs = net(spark, 1, 15, 24)
    q = pairs(spark, 3, 15).unionByName(spark.createDataFrame([(90, 3, 3, 300), (92, 3, 500, 300)], "qid long, s long, t long, eps_pm int"))
    inside = sorted(map(tuple, detour.extremes_between(arcs, q).collect()))
    assert inside and inside == sorted(map(tuple, detour.extremes(q, bounds.joint_bounds(arcs, q.select(F.col("t").alias("node")))).collect()))
    monkeypatch.setattr(storage, "LOCAL_ARCS", 0)
    assert inside == sorted(map(tuple, detour.extremes_between(arcs, q).collect()))


def test_components_inside_a_task(spark, monkeypatch):
    """A long way takes no rounds, and both forms name components alike."""
    from zoneroute import storage

    rng = random.Random(5)
    edges = spark.createDataFrame([(i, i + 1) for i in range(300) if i % 60] + [(rng.randrange(1000, 1060), rng.randrange(1000, 1060)) for _ in range(40)], "u long, v long")
    inside = sorted(map(tuple, zones.components(edges, limit=1).collect()))
    assert zones.components(edges.limit(0)).count() == 0
    monkeypatch.setattr(storage, "LOCAL_ARCS", 0)
    assert inside == sorted(map(tuple, zones.components(edges).collect()))


def test_zone_labels_leave_out_ways_over_third_zones(spark):
    """Three zones in a row: 1-2, 4-5 and 7-8; nothing leads from the first to the last but over the second."""
    rows = [(1, 2, 1, True), (2, 3, 2, False), (3, 4, 2, False), (4, 5, 1, True), (5, 6, 3, False), (6, 7, 1, False), (7, 8, 1, True)]
    edges = spark.createDataFrame(rows, "u long, v long, w long, p boolean")
    arcs = network.mark_preferred(network.build_arcs(edges), edges.filter("p")).cache()
    z = zones.zones_of(arcs).cache()
    for core in (0, 3, 64):
        ch = hierarchy.build_hierarchy(arcs.select("u", "v", "w"), core=core)
        made = overlay.overlay_by_hierarchy(overlay.zone_labels(ch, z))
        assert {(r["zu"], r["zv"], r["w"]) for r in made.collect()} == {(1, 4, 4), (4, 1, 4), (4, 7, 4), (7, 4, 4)}


@pytest.mark.parametrize("core", [2, 10])
def test_hierarchy_inside_a_task_agrees_with_rounds(spark, monkeypatch, core):
    from zoneroute import storage

    arcs, q = net(spark, 9, 30, 55), pairs(spark, 8, 30)
    z = zones.zones_of(arcs).cache()

    def answers():
        ch = hierarchy.build_hierarchy(arcs.select("u", "v", "w"), core=core)
        labels = hierarchy.hub_labels(ch, q.select(F.explode(F.array("s", "t")).alias("node")))
        return [sorted(map(tuple, f.collect())) for f in (hierarchy.hub_query(labels, q), overlay.overlay_paths_by_hierarchy(ch, overlay.zone_labels(ch, z), z, q))]

    inside = answers()
    assert inside[1] == sorted(map(tuple, contraction.zero_weight(arcs, q).collect()))
    monkeypatch.setattr(storage, "LOCAL_ARCS", 0)
    assert inside == answers()
