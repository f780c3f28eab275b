"""Query batches and the published experiment grid on the stand-in networks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: The published grid and its defaults; radii are scaled to the stand-ins (1:10).
ZONE_COUNTS = (20, 30, 50, 100, 200, 500)
RADII = (50, 100, 150, 200, 250)
EPS_PM = (100, 200, 300, 400, 500)
DEFAULT_ZONES, DEFAULT_RADIUS, DEFAULT_EPS = 100, 150, 300
QUERIES = 1000


def random_queries(spark: SparkSession, nodes: int, count: int = QUERIES, seed: int = 42, eps_pm: int = DEFAULT_EPS, component: DataFrame | None = None) -> DataFrame:
    """(qid, s, t, eps_pm) by linear congruences; pairs with equal ends, or in different components (node, zone_id), are left out."""
    q = spark.range(count).select(F.col("id").alias("qid"), F.expr(f"(7919 * id + 13) % {nodes}").alias("s"), F.expr(f"(104729 * id + {1009 * seed}) % {nodes}").alias("t"), F.lit(eps_pm).cast("int").alias("eps_pm"))
    q = q.filter("s <> t")
    if component is None:
        return q
    a, b = component.select(F.col("node").alias("s"), F.col("zone_id").alias("ca")), component.select(F.col("node").alias("t"), F.col("zone_id").alias("cb"))
    return q.join(a, "s").join(b, "t").filter("ca = cb").select("qid", "s", "t", "eps_pm")
