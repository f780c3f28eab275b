"""Reliable cuts of lineage, size checks before broadcasts, and the number of partitions that iterations use."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

#: A side is broadcast only if its rows, counted, are at most as many as this.
BROADCAST_ROWS = 2_000_000


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir, which driver and executors share; only where it is unset, a temporary folder (tests)."""
    folder = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not folder:
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="zoneroute-"))
        return spark.sparkContext.getCheckpointDir()
    if not spark.sparkContext.getCheckpointDir():
        spark.sparkContext.setCheckpointDir(folder)
    return folder


def cut(df: DataFrame) -> DataFrame:
    """The same rows, written to the shared folder and read again: lineage, plan and size estimates start afresh.

    (A checkpointed DataFrame keeps the estimate of its origin, which grows with every join of an iteration until it overflows.)
    """
    path = f"{shared_dir(df.sparkSession).rstrip('/')}/round-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._written = path
    return out


def cut_counting(df: DataFrame, flag: str = "fresh") -> tuple[DataFrame, int]:
    """``cut`` with the number of rows whose flag is set, counted while they are written (a retried stage may count them twice, never less)."""
    seen = Observation()
    out = cut(df.observe(seen, F.count_if(flag).alias("live")))
    live = seen.get.get("live")
    return out, out.filter(flag).count() if live is None else int(live)


def drop(df: DataFrame) -> None:
    """Deletes what ``cut`` wrote for this very DataFrame, once nothing reads it any more."""
    path = getattr(df, "_written", None)
    if path:
        context = df.sparkSession.sparkContext
        target = context._jvm.org.apache.hadoop.fs.Path(path)
        target.getFileSystem(context._jsc.hadoopConfiguration()).delete(target, True)


#: A frontier of at most so many rows goes to the arcs; a larger one is joined as the optimizer sees fit.
FRONTIER_ROWS = 200_000
#: Arcs up to this many are sent to the frontier instead, whatever its size.
RESIDENT_ROWS = 100_000
#: With such arcs, so many steps run between two writes.
STEPS = 4
#: Arcs up to this many go to every task as arrays (some 30 bytes an arc), and each search runs in one task.
LOCAL_ARCS = 5_000_000


class Side:
    """A join side whose size was measured: ``ready`` carries a broadcast hint only within the bound."""

    def __init__(self, df: DataFrame, bound: int = BROADCAST_ROWS):
        self.rows = df.count()
        self.small = self.rows <= bound
        self.ready = F.broadcast(df) if self.small else df


class Arcs:
    """Arcs that an iteration expands again and again: written once; small ones travel, of others the frontier does."""

    def __init__(self, arcs: DataFrame):
        self.table = cut(arcs)
        self.rows = self.table.count()
        self.resident = self.rows <= RESIDENT_ROWS
        self.origin = arcs.columns[0]
        ends = [c for c in arcs.columns if c != self.origin]
        #: one row per node with the arcs that leave it; broadcast, so only for resident arcs
        self.fans = F.broadcast(self.table.groupBy(F.col(self.origin).alias("_at")).agg(F.collect_list(F.struct(*ends)).alias("_fan")))

    def fanned(self, state: DataFrame, node: str, live: Column, keys: list[str], own: Column, grown) -> DataFrame:
        """Every state row and, where it is live, one row per arc that leaves it, in one pass (resident arcs only).

        ``own`` is the row itself as a struct, ``grown`` makes a struct of the same fields from an arc.
        """
        met = state.join(self.fans, (F.col(node) == F.col("_at")) & live, "left")
        return met.select(*keys, F.inline(F.concat(F.array(own), F.coalesce(F.transform("_fan", grown), F.array()))))

    def beside(self, front: DataFrame, live: int, on) -> DataFrame:
        """The frontier's rows with the arcs that leave them."""
        if self.resident:
            return front.join(F.broadcast(self.table), on(front, self.table))
        if live <= FRONTIER_ROWS:
            return self.table.join(F.broadcast(front), on(front, self.table))
        return front.join(self.table, on(front, self.table))


def rounds_partitions(spark: SparkSession, rows: int) -> int:
    """Partitions of an iteration's state: one for each 100,000 rows, between 2 and the session's shuffle partitions."""
    most = int(spark.conf.get("spark.sql.shuffle.partitions"))
    return max(1, min(most, 2 + rows // 100_000))
