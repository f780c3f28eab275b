"""Streams around the engine: visits, familiarity, zone changes, answers. Each equals its batch twin once the input is used up."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from zoneroute.operators import contraction
from zoneroute.storage import cut, shared_dir

LATE = "365 days"


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """events as a stream of (event_id, ts, node), with event time that watermarks accept."""
    path = f"{sf_dir}/events.parquet"
    schema = spark.read.parquet(path).schema
    # a folder with a glob: the source lists files, one file is one batch
    stream = spark.readStream.schema(schema).option("pathGlobFilter", "events*.parquet").parquet(sf_dir)
    return stream.select("event_id", F.col("ts").cast("timestamp").alias("ts"), (F.col("user_id") * 10 + F.get_json_object("props", "$.k").cast("long") % 10).alias("node"))


def drained(stream: DataFrame, mode: str = "append") -> DataFrame:
    """All rows that a stream yields when what is there now is used up. Results go to a folder through idempotent batches."""
    spark = stream.sparkSession
    base = f"{shared_dir(spark).rstrip('/')}/stream-{uuid.uuid4().hex}"

    def keep(batch: DataFrame, number: int) -> None:
        target = f"{base}/out" if mode == "append" else f"{base}/out/batch={number}"
        batch.write.mode("append" if mode == "append" else "overwrite").parquet(target)

    q = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{base}/state").trigger(availableNow=True).foreachBatch(keep).start()
    q.awaitTermination()
    try:
        found = spark.read.schema(stream.schema).parquet(f"{base}/out") if mode == "append" else spark.read.parquet(f"{base}/out")
    except Exception:  # no batch had rows
        return spark.createDataFrame([], stream.schema)
    if mode == "complete":
        last = found.agg(F.max("batch")).first()[0]
        return found.filter(F.col("batch") == last).drop("batch")
    return found


def visits_tumbling(events: DataFrame, width: str = "1 day") -> DataFrame:
    return events.withWatermark("ts", LATE).groupBy(F.window("ts", width).alias("w"), "node").agg(F.count("*").alias("visits")).select(F.unix_timestamp("w.start").alias("start"), "node", "visits")


def visits_sliding(events: DataFrame, width: str = "2 days", slide: str = "1 day") -> DataFrame:
    return events.withWatermark("ts", LATE).groupBy(F.window("ts", width, slide).alias("w"), "node").agg(F.count("*").alias("visits")).select(F.unix_timestamp("w.start").alias("start"), "node", "visits")


def visit_sessions(events: DataFrame, gap: str = "6 hours") -> DataFrame:
    return events.withWatermark("ts", LATE).groupBy(F.session_window("ts", gap).alias("w"), "node").agg(F.count("*").alias("visits")).select(F.unix_timestamp("w.start").alias("start"), "node", "visits")


def without_replays(events: DataFrame) -> DataFrame:
    return events.withWatermark("ts", LATE).dropDuplicatesWithinWatermark(["event_id"])


def familiarity(events: DataFrame, least: int = 3) -> DataFrame:
    """(node, visits): a node once it has been visited often enough; per-node state holds the count."""
    import pandas as pd
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def count(key: tuple, frames, state: GroupState):
        seen = state.get[0] if state.exists else 0
        total = seen + sum(len(f) for f in frames)
        state.update((total,))
        if seen < least <= total:
            yield pd.DataFrame({"node": [key[0]], "visits": [total]})

    return events.groupBy("node").applyInPandasWithState(count, "node long, visits long", "total long", "append", GroupStateTimeout.NoTimeout)


class ZoneMaintainer:
    """Applies batches of zone changes (u, v, is_pref) to a contracted network; a batch seen before is skipped."""

    def __init__(self, arcs: DataFrame, zones: DataFrame, carcs: DataFrame):
        self.arcs, self.zones, self.carcs, self.done = arcs, zones, carcs, set()

    def __call__(self, batch: DataFrame, number: int) -> None:
        if number in self.done:
            return
        changes = cut(batch.select("u", "v", "is_pref"))
        if not changes.isEmpty():
            self.arcs, self.zones, self.carcs = contraction.apply_zone_changes(self.carcs, self.arcs, self.zones, changes)
        self.done.add(number)


def maintain(changes: DataFrame, maintainer: ZoneMaintainer) -> ZoneMaintainer:
    base = f"{shared_dir(changes.sparkSession).rstrip('/')}/stream-{uuid.uuid4().hex}"
    changes.writeStream.option("checkpointLocation", base).trigger(availableNow=True).foreachBatch(maintainer).start().awaitTermination()
    return maintainer


def answers(queries: DataFrame, labels: DataFrame) -> DataFrame:
    """A stream of queries (qid, s, t) joined with static hub labels: candidates (qid, cost), to be reduced by the reader's least."""
    a = labels.select(F.col("node").alias("s"), "hub", F.col("dist").alias("ds"))
    b = labels.select(F.col("node").alias("t"), F.col("hub").alias("hub2"), F.col("dist").alias("dt"))
    joined = queries.join(a, "s").join(b, ["t"]).filter("hub = hub2")
    return joined.groupBy("qid").agg(F.min(F.col("ds") + F.col("dt")).alias("cost"))


def edge_times(left: DataFrame, right: DataFrame, within: str = "1 hour") -> DataFrame:
    """Two streams of reports (node, ts) matched within an interval."""
    a = left.withWatermark("ts", LATE).select(F.col("node").alias("a"), F.col("ts").alias("at"), F.col("event_id").alias("ea"))
    b = right.withWatermark("ts", LATE).select(F.col("node").alias("b"), F.col("ts").alias("bt"), F.col("event_id").alias("eb"))
    return a.join(b, F.expr(f"a = b AND bt > at AND bt <= at + INTERVAL {within}")).select("a", "ea", "eb")


def apply_batches(stream: DataFrame, action: Callable[[DataFrame, int], None]) -> None:
    base = f"{shared_dir(stream.sparkSession).rstrip('/')}/stream-{uuid.uuid4().hex}"
    stream.writeStream.option("checkpointLocation", base).trigger(availableNow=True).foreachBatch(action).start().awaitTermination()
