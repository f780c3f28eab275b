"""Dominance and skylines of labels (t, x)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def dominates(t1: Column, x1: Column, t2: Column, x2: Column) -> Column:
    """Before the other in both lexicographic orders: at least as good in both costs and better in one."""
    return (F.struct(t1.alias("a"), x1.alias("b")) < F.struct(t2.alias("a"), x2.alias("b"))) & (F.struct(x1.alias("a"), t1.alias("b")) < F.struct(x2.alias("a"), t2.alias("b")))


def skyline(points: DataFrame, *keys: str) -> DataFrame:
    """Rows (keys, t, x, ...) that no other dominates, one of equal ones: one sort by (t, x) and a running minimum, no self-join."""
    before = Window.partitionBy(*keys).orderBy("t", "x").rowsBetween(Window.unboundedPreceding, -1)
    marked = points.withColumn("_least", F.min("x").over(before))
    return marked.filter(F.col("_least").isNull() | (F.col("x") < F.col("_least"))).drop("_least")


def skyline_two_phase(points: DataFrame, *keys: str) -> DataFrame:
    """As ``skyline``, with a skyline of each partition first, so that a hot key moves few rows."""
    place = points.withColumn("_part", F.spark_partition_id())
    return skyline(skyline(place, *keys, "_part").drop("_part"), *keys)


def skyline_array(labels: Column) -> Column:
    """The skyline of an array of struct(t, x), as a native expression."""
    empty = F.array().cast("array<struct<t:bigint,x:bigint>>")
    return F.aggregate(F.array_sort(labels), empty, lambda acc, p: F.when((F.size(acc) == 0) | (p["x"] < F.element_at(acc, -1)["x"]), F.concat(acc, F.array(p))).otherwise(acc))
