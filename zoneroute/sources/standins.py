"""Deterministic networks from the given tables; every construction is integer arithmetic that SQL engines agree on.

Each function returns arcs (u, v, w) with both directions of an undirected edge, unless it says directed.
"""

from __future__ import annotations

import math
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from zoneroute.operators.network import build_arcs

SUPPLIER_SHIFT = 10**9

#: The worked example: u, v, w, preferred. Weights of g-j and d-t are free choices.
GOLDEN = [
    ("s", "a", 2, False), ("s", "d", 4, False), ("d", "e", 3, False), ("e", "h", 1, True), ("h", "t", 2, False), ("a", "b", 3, True),
    ("b", "c", 2, True), ("b", "f", 2, False), ("c", "g", 1, False), ("f", "i", 1, False), ("f", "e", 2, False), ("i", "h", 3, True),
    ("i", "g", 1, False), ("i", "j", 1, True), ("g", "j", 1, True), ("d", "t", 6, False),
]
GOLDEN_NAMES = "abcdefghijst"


def golden_id(name: str) -> int:
    return GOLDEN_NAMES.index(name) + 1


def golden(spark: SparkSession) -> DataFrame:
    """arcs (u, v, w, is_pref, x) of the worked example."""
    rows = [(golden_id(u), golden_id(v), w, p) for u, v, w, p in GOLDEN]
    edges = spark.createDataFrame(rows, "u long, v long, w long, is_pref boolean")
    both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v"), "w", "is_pref"))
    return both.withColumn("x", F.when(F.col("is_pref"), F.lit(0)).otherwise(F.col("w")).cast("long"))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _road(points: DataFrame, coarse: bool) -> DataFrame:
    """A sparse grid: neighbours to the right and below, a fifth of the edges missing, weights from both ends."""
    side = math.ceil(math.sqrt(points.count()))
    a, b = points.alias("a"), points.alias("b")
    grid = F.expr(f"a.node div {side}") == F.expr(f"b.node div {side}")
    right = a.join(b, (F.col("b.node") == F.col("a.node") + 1) & grid)
    below = a.join(b, F.col("b.node") == F.col("a.node") + side)
    mixed = (F.col("a.amount") + 3 * F.col("b.amount")).alias("m")
    edges = right.select(F.col("a.node").alias("u"), F.col("b.node").alias("v"), mixed).unionByName(below.select(F.col("a.node").alias("u"), F.col("b.node").alias("v"), mixed))
    weight = F.expr("1 + (m div 100) % 9") if coarse else F.expr("10 + (m div 100) % 90")
    return build_arcs(edges.filter("m % 100 >= 20").select("u", "v", weight.cast("long").alias("w")))


def _points(df: DataFrame, key: str, amount: str) -> DataFrame:
    return df.select(F.col(key).cast("long").alias("node"), F.round(F.abs(amount) * 100).cast("long").alias("amount"))


def road_small(spark: SparkSession, sf_dir: str, coarse: bool = False) -> DataFrame:
    return _road(_points(table(spark, sf_dir, "customer"), "c_custkey", "c_acctbal"), coarse)


def road_large(spark: SparkSession, sf_dir: str, coarse: bool = False) -> DataFrame:
    return _road(_points(table(spark, sf_dir, "orders"), "o_orderkey", "o_totalprice"), coarse)


def road_nodes(spark: SparkSession, sf_dir: str, which: str = "customer") -> DataFrame:
    """nodes (node, gx, gy) of a road network."""
    df, key = (table(spark, sf_dir, "customer"), "c_custkey") if which == "customer" else (table(spark, sf_dir, "orders"), "o_orderkey")
    side = math.ceil(math.sqrt(df.count()))
    return df.select(F.col(key).cast("long").alias("node")).select("node", F.expr(f"node % {side}").alias("gx"), F.expr(f"node div {side}").alias("gy"))


def trade(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers and suppliers, tied by the shortest delay between order and shipment; hubs on both sides."""
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey", "l_shipdate")
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderdate")
    joined = lines.join(orders, lines["l_orderkey"] == orders["o_orderkey"])
    days = F.abs(F.datediff("l_shipdate", "o_orderdate")).cast("long") + 1
    return build_arcs(joined.select(F.col("o_custkey").alias("u"), (F.col("l_suppkey") + SUPPLIER_SHIFT).alias("v"), days.alias("w")))


def parts_net(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = table(spark, sf_dir, "lineitem")
    return build_arcs(lines.select(F.col("l_partkey").alias("u"), (F.col("l_suppkey") + SUPPLIER_SHIFT).alias("v"), (F.floor("l_quantity") + 1).cast("long").alias("w")))


def nations(spark: SparkSession, sf_dir: str) -> DataFrame:
    """arcs with is_pref and x: nations that trade, lighter the more they trade; edges inside a region are preferred."""
    c = table(spark, sf_dir, "customer").select("c_custkey", F.col("c_nationkey").cast("long").alias("cn"))
    s = table(spark, sf_dir, "supplier").select("s_suppkey", F.col("s_nationkey").cast("long").alias("sn"))
    o = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    li = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey", "l_quantity")
    pairs = li.join(o, li["l_orderkey"] == o["o_orderkey"]).join(c, F.col("o_custkey") == F.col("c_custkey")).join(F.broadcast(s), F.col("l_suppkey") == F.col("s_suppkey"))
    flow = pairs.filter("cn <> sn").groupBy(F.least("cn", "sn").alias("u"), F.greatest("cn", "sn").alias("v")).agg(F.sum(F.floor("l_quantity")).cast("long").alias("q"))
    arcs = build_arcs(flow.select("u", "v", F.expr("1 + 100000 div (1 + q)").cast("long").alias("w")))
    region = table(spark, sf_dir, "nation").select(F.col("n_nationkey").cast("long").alias("n"), F.col("n_regionkey").alias("r"))
    a, b = F.broadcast(region).alias("a"), F.broadcast(region).alias("b")
    marked = arcs.join(a, F.col("u") == F.col("a.n")).join(b, F.col("v") == F.col("b.n")).select("u", "v", "w", (F.col("a.r") == F.col("b.r")).alias("is_pref"))
    return marked.withColumn("x", F.when(F.col("is_pref"), 0).otherwise(F.col("w")).cast("long"))


def walk_directed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Directed: from each event's place to the next one's, by time; the weight is one second more than the gap."""
    from pyspark.sql import Window

    e = table(spark, sf_dir, "events").select("event_id", "ts", (F.col("user_id") * 10 + F.get_json_object("props", "$.k").cast("long") % 10).alias("node"))
    # the walk is one sequence: it is cut into days, and a day's last event goes on to the next day's first
    day = F.to_date("ts")
    inside = Window.partitionBy("day").orderBy("ts", "event_id")
    rows = e.withColumn("day", day).withColumn("nv", F.lead("node").over(inside)).withColumn("nt", F.lead("ts").over(inside))
    within = rows.filter("nv is not null").select("node", "nv", "ts", "nt")
    ends = rows.groupBy("day").agg(F.max(F.struct("ts", "event_id", "node")).alias("last"), F.min(F.struct("ts", "event_id", "node")).alias("first"))
    order = Window.orderBy("day")  # a row a day
    across = ends.select(F.col("last.node").alias("node"), F.lead("first.node").over(order).alias("nv"), F.col("last.ts").alias("ts"), F.lead("first.ts").over(order).alias("nt")).filter("nv is not null")
    gap = F.unix_timestamp(F.col("nt").cast("timestamp")) - F.unix_timestamp(F.col("ts").cast("timestamp"))
    steps = within.unionByName(across).select(F.col("node").alias("u"), F.col("nv").alias("v"), (gap + 1).cast("long").alias("w"))
    return build_arcs(steps, directed=True)


def turn_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    """arcs with is_pref and x: each turn to the next of its conversation; turns of the assistant are preferred ground."""
    c = table(spark, sf_dir, "conversations").select((F.col("conv_id") * 1000 + F.col("turn")).alias("node"), "role", F.length("text").cast("long").alias("n"))
    a, b = c.alias("a"), c.alias("b")
    steps = a.join(b, F.col("b.node") == F.col("a.node") + 1).select(F.col("a.node").alias("u"), F.col("b.node").alias("v"), (F.coalesce("a.n", F.lit(0)) % 9 + 1).alias("w"), (F.col("a.role") == "assistant").alias("p"))
    both = steps.unionByName(steps.select(F.col("v").alias("u"), F.col("u").alias("v"), "w", "p"))
    return both.groupBy("u", "v").agg(F.min("w").alias("w"), F.bool_and("p").alias("is_pref")).withColumn("x", F.when(F.col("is_pref"), 0).otherwise(F.col("w")).cast("long"))


def site_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages in a chain by page_id along each host."""
    from pyspark.sql import Window

    p = table(spark, sf_dir, "pages").select("page_id", F.regexp_extract("url", r"^[a-z]+://([^/]+)", 1).alias("host"), F.length("url").cast("long").alias("n"))
    nxt = F.lead("page_id").over(Window.partitionBy("host").orderBy("page_id"))
    return build_arcs(p.withColumn("v", nxt).filter("v is not null").select(F.col("page_id").alias("u"), "v", F.col("n").alias("w")))


def _all_pairs(e: DataFrame) -> DataFrame:
    """(u, v, p, w) of all pairs that are compared."""
    labels = e.select(F.max("label")).first()[0] + 1
    norm = F.sqrt(F.aggregate("embedding", F.lit(0.0), lambda s, v: s + v.cast("double") * v.cast("double")))
    v = e.withColumn("norm", norm)
    placed = v.withColumn("group", F.explode(F.array_distinct(F.array(F.col("label"), (F.col("label") + labels - 1) % labels))))
    a, b = v.alias("a"), placed.alias("b")
    pairs = a.join(b, (F.col("a.label") == F.col("b.group")) & (F.col("a.vec_id") != F.col("b.vec_id")))
    dot = F.aggregate(F.zip_with("a.embedding", "b.embedding", lambda p, q: p.cast("double") * q.cast("double")), F.lit(0.0), lambda s, t: s + t)
    cosine = dot / (F.col("a.norm") * F.col("b.norm"))
    return pairs.select(F.col("a.vec_id").alias("u"), F.col("b.vec_id").alias("v"), (F.col("a.label") == F.col("b.label")).alias("p"), (1 + F.floor(1000 * (1 - cosine))).cast("long").alias("w"))


#: Vectors go to every task as arrays if they are at most so many numbers (4 bytes each there).
VECTOR_NUMBERS = 32_000_000
_ROWS, _COLUMNS = 128, 1024
_NONE = 1 << 50
#: More than any order of adding up can move 1000 times a cosine.
_ROUNDING = 1e-6


def _nearest_in_tasks(e: DataFrame, k: int) -> DataFrame | None:
    """(u, v, p, w): the k first of ``_all_pairs`` for each u by (w, v), compared block by block inside tasks; None if that doesn't fit.

    Weights agree with those there to the last bit: close to a step of a weight, products are added up in the order of the dimensions.
    """
    sizes = e.agg(F.count("*"), F.min(F.size("embedding")), F.max(F.size("embedding")), F.count_if(F.col("embedding").isNull() | F.col("label").isNull() | F.col("vec_id").isNull() | F.exists("embedding", lambda c: c.isNull())), F.count_distinct("vec_id")).first()
    count, low, high, odd, ids = sizes
    if not count or low != high or low < 1 or odd or ids != count or count * high > VECTOR_NUMBERS:
        return None
    rows = e.select("vec_id", F.col("label").cast("long").alias("label"), "embedding").toArrow()
    ids, label = (rows.column(c).to_numpy() for c in ("vec_id", "label"))
    by = np.lexsort((ids, label))
    numbers = rows.column("embedding").combine_chunks().flatten().to_numpy(zero_copy_only=False).reshape(count, high)[by]
    handed = e.sparkSession.sparkContext.broadcast((ids[by].astype(np.int64), label[by], np.ascontiguousarray(numbers.T)))
    labels = int(label.max()) + 1

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, label, stored = handed.value
        norm = np.zeros(len(ids))
        for d in stored:
            norm += d.astype(np.float64) ** 2
        norm = np.sqrt(norm)
        if not norm.all():
            raise ZeroDivisionError("a vector of length zero has no direction")
        for batch in batches:
            for begin in batch.column("id").to_pylist():
                yield from _block(ids, label, stored, norm, begin * _ROWS, labels, k)

    blocks = -(-count // _ROWS)
    return e.sparkSession.range(0, blocks, 1, min(blocks, 4 * e.sparkSession.sparkContext.defaultParallelism)).mapInArrow(run, "u long, v long, p boolean, w long")


def _block(ids: np.ndarray, label: np.ndarray, stored: np.ndarray, norm: np.ndarray, begin: int, labels: int, k: int) -> Iterator[pa.RecordBatch]:
    """The nearest of a block's rows, one label of the block after the other; vectors are ordered by (label, id)."""
    end = min(begin + _ROWS, len(ids))
    for own in np.unique(label[begin:end]):
        a = begin + np.flatnonzero(label[begin:end] == own)
        spans = [tuple(np.searchsorted(label, [o, o + 1])) for o in dict.fromkeys((int(own), (int(own) + 1) % labels))]
        left = stored[:, a].astype(np.float64)
        found = [(np.full((len(a), 1), _NONE), np.full((len(a), 1), -1))]
        for low, high in spans:
            for at in range(low, high, _COLUMNS):
                to = min(at + _COLUMNS, high)
                right = stored[:, at:to].astype(np.float64)
                far = 1000 * (1 - left.T @ right / (norm[a][:, None] * norm[at:to][None, :]))
                w = np.floor(far - _ROUNDING)
                # where rounding may decide, products are added up one dimension after the other
                i, j = np.nonzero(w != np.floor(far + _ROUNDING))
                for part in range(0, len(i), _COLUMNS):
                    m, n = i[part : part + _COLUMNS], j[part : part + _COLUMNS]
                    dot = np.zeros(len(m))
                    for c, d in zip(left[:, m], right[:, n]):
                        dot += c * d
                    w[m, n] = np.floor(1000 * (1 - dot / (norm[a[m]] * norm[at + n])))
                w = 1 + w.astype(np.int64)
                b = np.broadcast_to(np.arange(at, to), w.shape)
                w[b == a[:, None]] = _NONE
                if w.shape[1] > k:  # within one label places are ordered by id: the least (w, place) are the least (w, id)
                    first = np.argpartition(w * _COLUMNS + (b - at), k - 1, axis=1)[:, :k]
                    w, b = np.take_along_axis(w, first, 1), np.take_along_axis(b, first, 1)
                found.append((w, b))
        w, b = (np.concatenate(c, axis=1) for c in zip(*found))
        order = np.lexsort((ids[b], w), axis=1)[:, :k]
        w, b = np.take_along_axis(w, order, 1).ravel(), np.take_along_axis(b, order, 1).ravel()
        u = np.repeat(ids[a], order.shape[1])
        real = w < _NONE
        yield pa.RecordBatch.from_arrays([pa.array(u[real]), pa.array(ids[b[real]]), pa.array(label[b[real]] == own), pa.array(w[real])], names=["u", "v", "p", "w"])


def knn_net(spark: SparkSession, sf_dir: str, k: int = 4) -> DataFrame:
    """arcs with is_pref and x: nearest vectors among those of a label and the next one; edges inside a label are preferred.

    Vectors are compared inside groups (label and its successor), not all with all.
    """
    from pyspark.sql import Window

    e = table(spark, sf_dir, "embeddings").select("vec_id", "label", "embedding")
    nearest = _nearest_in_tasks(e, k)
    if nearest is None:
        ranked = _all_pairs(e)
        nearest = ranked.withColumn("rn", F.row_number().over(Window.partitionBy("u").orderBy("w", "v"))).filter(F.col("rn") <= k)
    both = nearest.select("u", "v", "w", "p").unionByName(nearest.select(F.col("v").alias("u"), F.col("u").alias("v"), "w", "p"))
    return both.groupBy("u", "v").agg(F.min("w").alias("w"), F.bool_and("p").alias("is_pref")).withColumn("x", F.when(F.col("is_pref"), 0).otherwise(F.col("w")).cast("long"))
