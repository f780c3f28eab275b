"""Where intermediate results go, and bounded hand-overs to the driver."""

from __future__ import annotations

import atexit
import tempfile
import uuid
from collections.abc import Callable, Iterator
from contextlib import contextmanager

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir; only where it is unset, a temporary folder (tests)."""
    folder = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not folder:
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="zoneroute-"))
        folder = spark.sparkContext.getCheckpointDir()
    elif not spark.sparkContext.getCheckpointDir():
        spark.sparkContext.setCheckpointDir(folder)
    return folder


_homes: dict[str, str] = {}


def home(spark: SparkSession) -> str:
    """This application's own folder in the shared one; it goes when the driver's Python ends."""
    name = spark.sparkContext.applicationId
    if name not in _homes:
        _homes[name] = f"{shared_dir(spark).rstrip('/')}/llm-{name}-{uuid.uuid4().hex[:8]}"
        atexit.register(lambda: _removed(spark, _homes[name]))
    return _homes[name]


def _removed(spark: SparkSession, path: str) -> None:
    try:
        context = spark.sparkContext
        target = context._jvm.org.apache.hadoop.fs.Path(path)
        target.getFileSystem(context._jsc.hadoopConfiguration()).delete(target, True)
    except Exception:  # the session has ended before the interpreter: nothing can be reached any more
        pass


def drop(*frames: DataFrame) -> None:
    """Deletes what ``stored`` wrote for these very DataFrames, once nothing reads it any more."""
    for df in frames:
        if path := getattr(df, "_written", None):
            _removed(df.sparkSession, path)


@contextmanager
def settings(spark: SparkSession, **values: str) -> Iterator[None]:
    """Runtime settings for what runs inside; the caller's come back. Dots are written as double underscores."""
    names = {k.replace("__", "."): v for k, v in values.items()}
    before = {k: spark.conf.get(k, None) for k in names}
    try:
        for k, v in names.items():
            spark.conf.set(k, v)
        yield
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


def cut(df: DataFrame) -> DataFrame:
    """The same rows, written reliably to the shared folder, with no lineage behind them."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def stored(df: DataFrame, name: str, rows: int | None = None) -> DataFrame:
    """As ``cut``, but as compressed Parquet; for wide or large intermediate results. Its shuffle files go at once.

    ``rows``: Arrow batches of at most so many rows while it is made, so that wide rows don't fill the memory outside the heap.
    """
    spark = df.sparkSession
    path = f"{home(spark)}/{name}-{uuid.uuid4().hex}"
    own = {"spark__sql__classic__shuffleDependency__fileCleanup__enabled": "true"}
    if rows:
        own["spark__sql__execution__arrow__maxRecordsPerBatch"] = str(rows)
    with settings(spark, **own):
        df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._written = path
    return out


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


#: Rows in an Arrow batch of whole texts.
TEXT_ROWS = 1000


def fresh(base: str, *frames: DataFrame) -> str:
    """A column name that none of the frames has (names count without case)."""
    taken = {c.lower() for df in frames for c in df.columns}
    name = base
    while name.lower() in taken:
        name += "_"
    return name


def even_labels(spark: SparkSession, parts: int) -> np.ndarray:
    """An int for each of ``parts`` partitions that a hash repartitioning deals to just that partition."""
    out = np.full(parts, -1, np.int64)
    begin, step = 0, 16 * parts + 64
    while (out < 0).any():
        rows = spark.range(begin, begin + step, 1, 1).select(F.col("id").cast("int").alias("k")).select("k", F.pmod(F.hash("k"), F.lit(parts)).alias("p")).toArrow()
        k, p = rows.column("k").to_numpy(), rows.column("p").to_numpy()
        out[p[::-1]] = k[::-1]
        begin += step
    return out


def once(value: Column, use: Callable[[Column], Column]) -> Column:
    """``use(value)`` with the value computed once a row: inside lambdas a plain expression is computed anew for each element."""
    return F.get(F.transform(F.array(value), use), 0)
