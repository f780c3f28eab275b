"""Edge lists from files and memory, and where results go."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

EDGES = "u BIGINT, v BIGINT, w BIGINT"


def read_edges(spark: SparkSession, path: str, form: str = "parquet", scale: int = 1) -> DataFrame:
    """(u, v, w) from parquet, csv, json, orc or text (blank-separated); real weights are scaled and rounded, bad rows rejected."""
    if form == "text":
        parts = F.split(F.trim("value"), r"\s+")
        raw = spark.read.text(path).select(*(F.get(parts, i).alias(c) for i, c in enumerate(("u", "v", "w"))))
    elif form in ("csv", "json"):
        raw = getattr(spark.read.schema("u BIGINT, v BIGINT, w DOUBLE"), form)(path)
    else:
        raw = spark.read.format(form).load(path)
    typed = raw.select(F.col("u").try_cast("bigint").alias("u"), F.col("v").try_cast("bigint").alias("v"), F.round(F.col("w").try_cast("double") * scale).cast("bigint").alias("w"))
    return typed.filter("u is not null and v is not null and w > 0")


def name_edges(edges: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(arcs with BIGINT ends, names (name, node)) of edges between text names; ids are hashes, checked to be distinct."""
    names = edges.select(F.explode(F.array("u", "v")).alias("name")).distinct().withColumn("node", F.xxhash64("name").bitwiseAND(F.lit((1 << 62) - 1)))
    if not names.groupBy("node").count().filter("count > 1").isEmpty():
        raise ValueError("two names share an id")
    a, b = names.select(F.col("name").alias("u"), F.col("node").alias("nu")), names.select(F.col("name").alias("v"), F.col("node").alias("nv"))
    return edges.join(a, "u").join(b, "v").select(F.col("nu").alias("u"), F.col("nv").alias("v"), "w"), names


def save_arcs(arcs: DataFrame, path: str, profile: int = 0) -> None:
    """Parquet by profile, sorted by u, so that scans prune profiles and skip row groups."""
    arcs.withColumn("profile_id", F.lit(profile).cast("long")).repartitionByRange("u").sortWithinPartitions("u").write.partitionBy("profile_id").mode("overwrite").parquet(path)


def save_bucketed(arcs: DataFrame, table: str, buckets: int = 64) -> None:
    """A table bucketed by u: joins of frontiers on u need no shuffle of the arcs."""
    arcs.write.bucketBy(buckets, "u").sortBy("u").mode("overwrite").saveAsTable(table)


class GridSource(DataSource):
    """A grid network as a data source: spark.read.format("grid_edges").option("side", n).load()."""

    @classmethod
    def name(cls) -> str:
        return "grid_edges"

    def schema(self) -> str:
        return EDGES

    def reader(self, schema) -> DataSourceReader:
        return _GridReader(int(self.options.get("side", "10")), int(self.options.get("parts", "4")))


class _GridReader(DataSourceReader):
    def __init__(self, side: int, parts: int):
        self.side, self.parts = side, parts

    def partitions(self):
        return [InputPartition(i) for i in range(self.parts)]

    def read(self, partition):
        side = self.side
        for row in range(partition.value, side, self.parts):
            for column in range(side):
                node = row * side + column
                if column + 1 < side:
                    yield node, node + 1, 1 + (node * 7) % 5
                if row + 1 < side:
                    yield node, node + side, 1 + (node * 3) % 5
