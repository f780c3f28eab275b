"""SQL-defined functions, which the optimizer inlines, and a table function."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def register(spark: SparkSession) -> None:
    """dominates(t1, x1, t2, x2) and near_shortest(t, dist, eps_pm) as temporary SQL functions; route_edges(path) as a table function."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION dominates(t1 BIGINT, x1 BIGINT, t2 BIGINT, x2 BIGINT) RETURNS BOOLEAN RETURN t1 <= t2 AND x1 <= x2 AND (t1 < t2 OR x1 < x2)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION near_shortest(t BIGINT, dist BIGINT, eps_pm INT) RETURNS BOOLEAN RETURN t * 1000 <= (1000 + eps_pm) * dist")
    spark.udtf.register("route_edges", RouteEdges)


def _edges():
    from pyspark.sql.functions import udtf

    @udtf(returnType="seq: int, u: bigint, v: bigint")
    class Edges:
        def eval(self, path):
            for i in range(len(path or []) - 1):
                yield i, path[i], path[i + 1]

    return Edges


RouteEdges = _edges()


def skyline_udaf():
    """A grouped-aggregate pandas function: the baseline that the window form of the skyline is compared with."""
    from pyspark.sql.functions import PandasUDFType, pandas_udf

    def skyline_size(t, x):
        order = pd.DataFrame({"t": t, "x": x}).sort_values(["t", "x"])
        least = order.x.cummin().shift(fill_value=2**62)
        return int((order.x < least).sum())

    return pandas_udf(skyline_size, "bigint", PandasUDFType.GROUPED_AGG)


def skyline_sizes(points: DataFrame, key: str) -> DataFrame:
    """(key, n) by the pandas aggregate."""
    return points.groupBy(key).agg(skyline_udaf()("t", "x").alias("n"))


def native_skyline_sizes(points: DataFrame, key: str) -> DataFrame:
    from zoneroute.operators.skyline import skyline

    return skyline(points, key).groupBy(key).agg(F.count("*").alias("n"))
