"""Toxicity: a linear classifier on character n-grams whose features are scaled by naive Bayes log-count ratios.

Features are the n-grams of 3 to 6 characters (code points) of the text in lower case, white space runs as they are, hashed into buckets; a
feature is present or absent in a text. The log-count ratio of a bucket compares its smoothed share among toxic and other
training texts; buckets whose counts differ no more than chance allows have ratio 0 and drop out. A logistic regression
is then fitted on presence times ratio.

Long texts are read in windows that share the characters of an n-gram, so a window's borders hide none.

Fit: a bounded sample of labelled rows (``FIT_ROWS``, those with the smallest hashed ids). Scoring covers every whole text.
Defined results: null or empty text has no features and scores the intercept; rows whose label is null aren't learned from;
with fewer than two classes to learn from every score is the share of toxic labels (0 without labels); repeated rows and
ids are scored each for itself.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StructField, StructType

from zoneroute.llm.arrow_text import code_points, pieces, slices
from zoneroute.llm.session_io import TEXT_ROWS, documents, fresh, stored

FIT_ROWS = 20_000
FIT_TASKS = 16
ORDERS = (3, 4, 5, 6)
BUCKET_BITS = 20
MIN_Z = 5.0
CUTOFF = 0.3
#: Windows of a long text share so many bytes: at least the characters of the longest n-gram.
SHARED_BYTES = 4 * max(ORDERS)

_SPREAD = np.uint64(0x9E3779B97F4A7C15)


def grams(column: pa.Array) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """For each order: row and bucket of every n-gram that lies inside one text."""
    points, offsets = code_points(column)
    n = len(points)
    row = np.repeat(np.arange(len(offsets) - 1, dtype=np.int32), np.diff(offsets))
    points = points.astype(np.uint64)
    rolled = np.zeros(n, np.uint64)
    for order in range(1, max(ORDERS) + 1):
        if n < order:
            return
        rolled = rolled[: n - order + 1] * np.uint64(1_114_117) + points[order - 1 :] + np.uint64(1)
        if order in ORDERS:
            keep = row[: n - order + 1] == row[order - 1 :]
            bucket = ((rolled + np.uint64(order)) * _SPREAD) >> np.uint64(64 - BUCKET_BITS)
            yield row[: n - order + 1][keep], bucket.astype(np.int32)[keep]


def present(column: pa.Array, wanted: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Distinct (row, bucket); only buckets that are ``wanted``, if given."""
    found = []
    for piece in pieces(column, overlap=SHARED_BYTES):
        for row, bucket in grams(piece.column()):
            if wanted is not None:
                hit = wanted[bucket]
                row, bucket = row[hit], bucket[hit]
            found.append(np.unique((piece.rows[row] << BUCKET_BITS) | bucket))
    keys = np.unique(np.concatenate(found)) if found else np.zeros(0, np.int64)
    return keys >> BUCKET_BITS, keys & ((1 << BUCKET_BITS) - 1)


@dataclass
class Model:
    intercept: float
    weights: np.ndarray  # by bucket, ratio included

    def score(self, column: pa.Array) -> np.ndarray:
        out = np.full(len(column), self.intercept)
        row, bucket = present(column, self.weights != 0)
        np.add.at(out, row, self.weights[bucket])
        return 1 / (1 + np.exp(-np.clip(out, -30, 30)))


def training_sample(docs: DataFrame, labels: DataFrame, label: str, allowed: Column, rows: int) -> DataFrame:
    """text and y of at most ``rows`` labelled documents, those with the smallest hashed ids."""
    usable = labels.filter(F.col(label).isin(0, 1) & F.col("doc_id").isNotNull()).filter(allowed)
    chosen = (
        usable.groupBy("doc_id").agg(F.max(label).cast("int").alias("y"))
        .orderBy(F.xxhash64("doc_id"), "doc_id").limit(rows)
    )
    sample = docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id").select("doc_id", "text", "y")
    # at most ``rows`` texts (and repetitions of their ids), gathered in few tasks, as every task counts all buckets
    return stored(sample.repartition(FIT_TASKS), "sample", TEXT_ROWS)


def fit(sample: DataFrame) -> Model:
    """Two passes over the sample: counts by bucket, then presence of the buckets that tell the classes apart."""

    def count(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = np.zeros((2, 1 << BUCKET_BITS), np.int32)
        texts = np.zeros(2, np.int64)
        for batch in slices(batches, "text"):
            y = batch.column("y").to_numpy(zero_copy_only=False)
            row, bucket = present(batch.column("text"))
            for k in (0, 1):
                counts[k] += np.bincount(bucket[y[row] == k], minlength=counts.shape[1]).astype(np.int32)
                texts[k] += (y == k).sum()
        used = np.flatnonzero(counts.sum(0))
        yield pa.RecordBatch.from_pydict({"bucket": pa.array([-1, *used.tolist()], pa.int32()), "clean": pa.array(np.concatenate([texts[:1], counts[0][used]]), pa.int64()), "toxic": pa.array(np.concatenate([texts[1:], counts[1][used]]), pa.int64())})

    totals = sample.select("text", "y").mapInArrow(count, "bucket int, clean long, toxic long").groupBy("bucket").agg(F.sum("clean").alias("clean"), F.sum("toxic").alias("toxic"))
    totals = stored(totals.filter((F.col("bucket") < 0) | (F.col("clean") + F.col("toxic") >= 4)), "counts")
    head = totals.filter("bucket < 0").first()
    n0, n1 = (float(head["clean"]), float(head["toxic"])) if head else (0.0, 0.0)
    weights = np.zeros(1 << BUCKET_BITS, np.float32)
    if not n0 or not n1:
        share = n1 / (n0 + n1) if n0 + n1 else 0.0
        return Model(float(np.log((share + 1e-6) / (1 - share + 1e-6))), weights)
    share = n1 / (n0 + n1)
    body = totals.filter("bucket >= 0")
    sums = body.agg(F.sum("clean"), F.sum("toxic"), F.count("*")).first()
    seen = F.col("clean") + F.col("toxic")
    z = (F.col("toxic") - seen * share) / F.sqrt(seen * (share * (1 - share)))
    # only the buckets that tell the classes apart reach the driver, at most 2**BUCKET_BITS
    kept = body.filter(F.abs(z) >= MIN_Z).toArrow()
    bucket, c0, c1 = (kept.column(c).to_numpy() for c in ("bucket", "clean", "toxic"))
    ratio = np.log(((c1 + 1) / (sums[1] + sums[2])) / ((c0 + 1) / (sums[0] + sums[2]))) if len(bucket) else np.zeros(0)
    if not len(bucket):
        return Model(float(np.log(share / (1 - share))), weights)
    place = np.full(1 << BUCKET_BITS, -1, np.int32)
    place[bucket] = np.arange(len(bucket))
    handed = sample.sparkSession.sparkContext.broadcast(place)

    def presence(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        places = handed.value
        for batch in slices(batches, "text"):
            row, found = present(batch.column("text"), places >= 0)
            ends = np.searchsorted(row, np.arange(batch.num_rows + 1))
            yield pa.RecordBatch.from_arrays([batch.column("y"), pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(places[found], pa.int32()))], names=["y", "features"])

    rows = sample.select("text", "y").mapInArrow(presence, "y int, features array<int>").toArrow()
    y = rows.column("y").to_numpy().astype(np.float64)
    lists = rows.column("features").combine_chunks()
    columns = lists.flatten().to_numpy()
    row = np.repeat(np.arange(len(y)), np.diff(lists.offsets.to_numpy()))
    w, b = _logistic(row, columns, ratio, y)
    weights[bucket] = w * ratio
    return Model(b, weights)


def _logistic(row: np.ndarray, column: np.ndarray, ratio: np.ndarray, y: np.ndarray, steps: int = 300, decay: float = 1e-3) -> tuple[np.ndarray, float]:
    """Full-batch logistic regression on presence times ratio, by Adam from a start at the base rate."""
    value = ratio[column]
    theta = np.zeros(len(ratio) + 1)
    theta[-1] = np.log(y.mean() / (1 - y.mean()))
    m, v = np.zeros_like(theta), np.zeros_like(theta)
    for step in range(1, steps + 1):
        p = 1 / (1 + np.exp(-np.clip(np.bincount(row, theta[column] * value, minlength=len(y)) + theta[-1], -30, 30)))
        e = (p - y) / len(y)
        g = np.append(np.bincount(column, e[row] * value, minlength=len(ratio)) + decay / len(ratio) * theta[:-1], e.sum())
        m, v = 0.9 * m + 0.1 * g, 0.999 * v + 0.001 * g * g
        theta -= 0.05 * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.999**step)) + 1e-8)
    return theta[:-1], float(theta[-1])


def score(docs: DataFrame, model: Model, name: str = "score") -> DataFrame:
    """``docs`` with a score column of that name, each row in its place; the text must be in column text."""
    handed = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, "text"):
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(handed.value.score(batch.column("text")))], [*batch.schema.names, name])

    return docs.mapInArrow(run, StructType([*docs.schema.fields, StructField(name, DoubleType())]))


def _held_out() -> Column:
    return F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(4)) == 2


def _trained(spark: SparkSession, docs: DataFrame, sf_dir: str) -> Model:
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").select("doc_id", "toxic")
    return fit(training_sample(docs, labels, "toxic", ~_held_out(), FIT_ROWS))


def op3_toxicity_nb(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir).select("doc_id", "text")
    scored = score(docs, _trained(spark, docs, sf_dir))
    return stored(scored.select("doc_id", F.coalesce(_held_out(), F.lit(False)).alias("held_out"), "score", (F.col("score") >= CUTOFF).cast("int").alias("predicted")), "toxicity", TEXT_ROWS)


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """First pipeline stage: documents that the operator predicts to be toxic go."""
    model = _trained(spark, docs, sf_dir)
    name = fresh("toxic_score", docs)
    return stored(score(docs, model, name).filter(F.col(name) < CUTOFF).drop(name), "not-toxic", TEXT_ROWS)
