"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

The batch is the published one: 1,000 random queries, 100 zones of radius 150 (1:10), a detour of 30 per cent, on the stand-in
networks. Offline and online times are told apart; ratios compare the methods.
"""

from __future__ import annotations

import json
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))
os.environ.setdefault("PYTHONPATH", os.path.dirname(os.path.abspath(__file__)))


def main() -> None:
    from pyspark.sql import SparkSession
    from pyspark.sql import functions as F

    from zoneroute import experiments
    from zoneroute.operators import contraction, kernels, zones
    from zoneroute.queries import routing
    from zoneroute.storage import cut

    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = int(os.environ.get("BENCH_CPUS", "8"))
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", str(cpus)).config("spark.driver.memory", "12g")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    spark.range(100).count()
    times: dict[str, float] = {}
    notes: dict[str, float] = {}

    def clock(name, f):
        begin = time.perf_counter()
        out = f()
        times[name] = round(time.perf_counter() - begin, 3)
        return out

    arcs = clock("prep_zones_z100_r150", lambda: experiments.ball_setting(spark, sf_dir, 100, 150))
    z = clock("prep_components", lambda: cut(zones.zones_of(arcs)))
    carcs = clock("prep_contraction", lambda: cut(contraction.contract(arcs, z)))
    queries = cut(experiments.asked(spark, sf_dir, 1000))
    net = kernels.Network.collect(arcs)
    small = kernels.Network.collect(carcs.select(F.col("cu").alias("u"), F.col("cv").alias("v"), "w", F.col("w").alias("x")))
    lifted = cut(contraction.lift_queries(queries, z).withColumn("eps_pm", F.lit(0)))
    a = clock("lop_contracted_1000", lambda: kernels.run_queries(small, lifted, "lop").agg(F.sum("x"), F.sum("labels")).first())
    b = clock("lop_full_network_1000", lambda: kernels.run_queries(net, queries, "lop").agg(F.sum("x"), F.sum("labels")).first())
    notes["lop_settled_ratio"] = round(b[1] / max(1, a[1]), 2)
    fast = clock("bdp_btls_1000", lambda: kernels.run_queries(net, queries, "btls").agg(F.sum("x"), F.sum("labels"), F.avg("seconds")).first())
    some = queries.filter("qid < 100")
    slow = clock("bdp_pls_100", lambda: kernels.run_queries(net, some, "pls").agg(F.sum("x"), F.sum("labels"), F.avg("seconds")).first())
    same = kernels.run_queries(net, some, "btls").agg(F.sum("x"), F.sum("labels"), F.avg("seconds")).first()
    notes["bdp_seconds_per_query_btls"], notes["bdp_seconds_per_query_pls"] = round(fast[2], 4), round(slow[2], 4)
    notes["bdp_speed_up"], notes["bdp_label_ratio"] = round(slow[2] / same[2], 2), round(slow[1] / max(1, same[1]), 2)
    notes["answers_equal"] = int(slow[0] == same[0] and (a[0] or 0) == (b[0] or 0))
    large = experiments.ball_setting(spark, sf_dir, 500, 150, "orders")
    big = kernels.Network.collect(large)
    got = clock("bdp_btls_large_100", lambda: kernels.run_queries(big, experiments.asked(spark, sf_dir, 100, network="orders"), "btls").agg(F.avg("seconds")).first())
    notes["bdp_seconds_per_query_btls_large"] = round(got[0], 4)
    for name in ("net_trade_arcs", "sssp_trade", "zone_visited_nodes"):
        clock(name, lambda name=name: routing.QUERIES[name](spark, sf_dir).write.format("noop").mode("overwrite").save())
    print(json.dumps({"metric": "bdp_btls_1000_queries", "value": times["bdp_btls_1000"], "unit": "sec", "queries": times, "notes": notes, "sf": os.path.basename(sf_dir.rstrip("/"))}))


if __name__ == "__main__":
    main()
