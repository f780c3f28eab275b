"""Measures over results: response times, speed-ups, sizes, quality of answers."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def response_times(runs: DataFrame) -> DataFrame:
    """(method, queries, mean_s, p50_s, p95_s) of rows (method, seconds)."""
    return runs.groupBy("method").agg(F.count("*").alias("queries"), F.avg("seconds").alias("mean_s"), F.percentile("seconds", F.lit(0.5)).alias("p50_s"), F.percentile("seconds", F.lit(0.95)).alias("p95_s"))


def speed_up(times: DataFrame, slow: str, fast: str) -> DataFrame:
    """(ratio, magnitude): how many times faster, and its decimal logarithm; times (method, mean_s)."""
    wide = times.groupBy().pivot("method", [slow, fast]).agg(F.first("mean_s"))
    ratio = F.col(f"`{slow}`") / F.col(f"`{fast}`")
    return wide.select(ratio.alias("ratio"), F.log10(ratio).alias("magnitude"))


def network_sizes(arcs: DataFrame, carcs: DataFrame, overlay: DataFrame) -> DataFrame:
    """(what, nodes, arcs) of the original, the contracted and the overlay network."""
    def one(df: DataFrame, what: str, u: str) -> DataFrame:
        return df.agg(F.countDistinct(u).alias("nodes"), F.count("*").alias("arcs")).select(F.lit(what).alias("what"), "nodes", "arcs")

    return one(arcs, "network", "u").unionByName(one(carcs, "contracted", "cu")).unionByName(one(overlay, "overlay", "zu"))


def quality(answers: DataFrame) -> DataFrame:
    """(answered, stretch_pm, outside_pm): mean t/dist and x/t in per mille of answers (t, x, dist)."""
    ok = answers.filter("t is not null and dist > 0")
    return ok.agg(F.count("*").alias("answered"), F.floor(F.sum("t") * 1000 / F.sum("dist")).cast("long").alias("stretch_pm"), F.floor(F.sum("x") * 1000 / F.sum("t")).cast("long").alias("outside_pm"))


def over_limit_share(least_outside: DataFrame, limits: DataFrame) -> DataFrame:
    """(queries, over): least-outside paths (qid, t) whose time exceeds the limit."""
    return least_outside.join(limits.select("qid", "limit_t"), "qid").agg(F.count("*").alias("queries"), F.count_if(F.col("t") > F.col("limit_t")).alias("over"))


def error(answers: DataFrame, exact: DataFrame) -> DataFrame:
    """(compared, wrong): rows of (qid, x) that differ."""
    return answers.select("qid", F.col("x").alias("got")).join(exact.select("qid", "x"), "qid", "full_outer").agg(F.count("*").alias("compared"), F.count_if(~F.col("got").eqNullSafe(F.col("x"))).alias("wrong"))
