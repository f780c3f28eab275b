"""Quality: attention-based multiple-instance learning over a document's passages.

A passage is a line, cut after every ``PASSAGE_BYTES`` bytes. Each passage is encoded by its shape (shares of character
classes, word lengths, repetition inside the document) and a learned hidden layer; a gated attention (tanh times sigmoid)
weighs the passages of a document, and the weighted sum of their codes is scored. All parameters are learned from document
labels only.

Fit: a bounded sample of labelled rows (``FIT_ROWS``). Scoring covers every passage of every text. Defined results: null or
empty text is one empty passage; labels that are null aren't learned from; without both classes to learn from, every
score is the share of good labels (0.5 without labels); repeated rows and ids are scored each for itself.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StructField, StructType

from zoneroute.llm.arrow_text import buffers, prefix_hash, range_hash, slices, words
from zoneroute.llm.session_io import documents
from zoneroute.llm.toxicity_nb import training_sample

FIT_ROWS = 12_000
PASSAGE_BYTES = 2048
HIDDEN = 24
GATE = 12
CUTOFF = 0.3


def _class_table() -> np.ndarray:
    table = np.full(256, 10, np.uint8)
    table[97:123] = 0
    table[65:91] = 1
    table[48:58] = 2
    table[32] = table[9] = table[13] = 3
    for k, chars in ((4, b".,;:"), (5, b"!?"), (6, b"*#$%&@~^"), (7, b"|_=+<>/\\-"), (8, b"()[]{}\"'`")):
        table[list(chars)] = k
    table[128:] = 9
    return table


_CLASS = _class_table()
CLASSES = 11
FEATURES = CLASSES + 13


def encode_passages(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Shape features of every passage, and where each row's passages begin (one more entry than rows)."""
    data, offsets = buffers(column)
    n = len(data)
    newline = np.flatnonzero(data == 10) + 1
    begins = np.unique(np.concatenate([offsets[:-1], newline[newline < n], offsets[-1:]]))
    sizes = np.diff(np.append(begins, n))
    cuts = np.maximum(1, -(-sizes // PASSAGE_BYTES))
    begins = np.repeat(begins, cuts) + PASSAGE_BYTES * (np.arange(cuts.sum()) - np.repeat(np.cumsum(cuts) - cuts, cuts))
    begins = begins[begins < n]
    row_of = np.searchsorted(offsets, begins, side="right") - 1
    filled = np.zeros(len(column), bool)
    filled[row_of] = True
    ends = np.append(begins[1:], n)
    size = (ends - begins).astype(np.float64)
    m = len(begins)
    x = np.zeros((m, FEATURES), np.float32)
    if m:
        passage = np.repeat(np.arange(m), ends - begins)
        counts = np.bincount(passage * CLASSES + _CLASS[data], minlength=m * CLASSES).reshape(m, CLASSES)
        x[:, :CLASSES] = counts / size[:, None]
        wb, we, _ = words(data, offsets)
        wp = np.searchsorted(begins, wb, side="right") - 1
        nw = np.maximum(1, np.bincount(wp, minlength=m))
        length = (we - wb).astype(np.float64)
        hashes = range_hash(prefix_hash(data), wb, we)
        upper = (data[wb] >= 65) & (data[wb] <= 90) if len(wb) else np.zeros(0, bool)
        last_upper = (data[we - 1] >= 65) & (data[we - 1] <= 90) if len(wb) else upper
        spaced = np.zeros(len(wb), bool)
        inner = we < n
        spaced[inner] = np.isin(data[we[inner]], (32, 10, 44, 46))
        order = np.lexsort((hashes, wp))
        same = np.zeros(len(wb), bool)
        same[order[1:]] = (hashes[order[1:]] == hashes[order[:-1]]) & (wp[order[1:]] == wp[order[:-1]])
        share = lambda flags: np.bincount(wp, flags, minlength=m) / nw
        c = CLASSES
        x[:, c] = np.log1p(size) / 8
        x[:, c + 1] = np.log1p(nw) / 6
        x[:, c + 2] = share(length) / 10
        x[:, c + 3] = np.sqrt(np.maximum(0, share(length**2) - share(length) ** 2)) / 10
        x[:, c + 4] = share(upper)
        x[:, c + 5] = share(upper & last_upper & (length > 1))
        x[:, c + 6] = share(same)
        x[:, c + 7] = share(spaced)
        x[:, c + 8] = share(length <= 3)
        # repetition of whole passages and of words across the document
        ph = range_hash(prefix_hash(data), begins, ends)
        order = np.lexsort((ph, row_of))
        again = np.zeros(m, bool)
        again[order[1:]] = (ph[order[1:]] == ph[order[:-1]]) & (row_of[order[1:]] == row_of[order[:-1]])
        x[:, c + 9] = again
        wr = row_of[wp]
        order = np.lexsort((hashes, wr))
        old = np.zeros(len(wb), bool)
        old[order[1:]] = (hashes[order[1:]] == hashes[order[:-1]]) & (wr[order[1:]] == wr[order[:-1]])
        x[:, c + 10] = share(old)
        x[:, c + 11] = np.log1p(np.bincount(row_of, minlength=len(column))[row_of]) / 6
        x[:, c + 12] = np.log1p(np.diff(offsets)[row_of]) / 10
    # a row without bytes has one empty passage
    bare = np.flatnonzero(~filled)
    if len(bare):
        row_of = np.concatenate([row_of, bare])
        order = np.argsort(row_of, kind="stable")
        x = np.concatenate([x, np.zeros((len(bare), FEATURES), np.float32)])[order]
        row_of = row_of[order]
    return x, np.searchsorted(row_of, np.arange(len(column) + 1))


@dataclass
class Model:
    mean: np.ndarray
    scale: np.ndarray
    theta: dict[str, np.ndarray]
    constant: float | None = None

    def score(self, column: pa.Array) -> np.ndarray:
        if self.constant is not None:
            return np.full(len(column), self.constant)
        if not len(column):
            return np.zeros(0)
        x, begins = encode_passages(column)
        return _forward(self.theta, (x - self.mean) / self.scale, begins)["p"]


def _forward(t: dict[str, np.ndarray], x: np.ndarray, begins: np.ndarray) -> dict[str, np.ndarray]:
    starts, bag = begins[:-1], np.repeat(np.arange(len(begins) - 1), np.diff(begins))
    h = np.tanh(x @ t["W"] + t["b"])
    v, u = np.tanh(h @ t["V"]), 1 / (1 + np.exp(-(h @ t["U"])))
    e = (v * u) @ t["w"]
    e = np.exp(e - np.maximum.reduceat(e, starts)[bag])
    a = e / np.add.reduceat(e, starts)[bag]
    z = np.add.reduceat(a[:, None] * h, starts)
    p = 1 / (1 + np.exp(-np.clip(z @ t["c"] + t["d"], -30, 30)))
    return {"h": h, "v": v, "u": u, "a": a, "z": z, "p": p, "bag": bag}


def _gradients(t: dict[str, np.ndarray], x: np.ndarray, begins: np.ndarray, y: np.ndarray) -> dict[str, np.ndarray]:
    f = _forward(t, x, begins)
    starts, bag, h, v, u, a = begins[:-1], f["bag"], f["h"], f["v"], f["u"], f["a"]
    dz_out = (f["p"] - y) / len(y)
    dz = dz_out[:, None] * t["c"]
    da = (dz[bag] * h).sum(1)
    de = a * (da - np.add.reduceat(a * da, starts)[bag])
    dvu = de[:, None] * t["w"]
    dv, du = dvu * u * (1 - v * v), dvu * v * u * (1 - u)
    dh = (a[:, None] * dz[bag] + dv @ t["V"].T + du @ t["U"].T) * (1 - h * h)
    return {"W": x.T @ dh, "b": dh.sum(0), "V": h.T @ dv, "U": h.T @ du, "w": (v * u).T @ de, "c": f["z"].T @ dz_out, "d": np.array([dz_out.sum()])}


def fit(sample: DataFrame, epochs: int = 60, seed: int = 5) -> Model:
    """``sample``: text and y, of bounded size; passages are encoded on the executors, the small network is fitted on the driver."""

    def encode(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, "text"):
            x, begins = encode_passages(batch.column("text"))
            packed = [x[a:b].tobytes() for a, b in zip(begins[:-1], begins[1:])]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("y"), pa.array(packed, pa.binary())], names=["doc_id", "y", "x"])

    kind = dict(sample.dtypes)["doc_id"]
    rows = sample.mapInArrow(encode, f"doc_id {kind}, y int, x binary").toArrow().sort_by("doc_id")
    y = rows.column("y").to_numpy().astype(np.float32)
    if not len(y) or y.min() == y.max():
        return Model(np.zeros(FEATURES), np.ones(FEATURES), {}, float(y.mean()) if len(y) else 0.5)
    bags = [np.frombuffer(b, np.float32).reshape(-1, FEATURES) for b in rows.column("x").to_pylist()]
    x = np.concatenate(bags)
    begins = np.concatenate([[0], np.cumsum([len(b) for b in bags])])
    mean, scale = x.mean(0), x.std(0) + 1e-3
    x = (x - mean) / scale
    rng = np.random.default_rng(seed)
    shapes = {"W": (FEATURES, HIDDEN), "b": (HIDDEN,), "V": (HIDDEN, GATE), "U": (HIDDEN, GATE), "w": (GATE,), "c": (HIDDEN,), "d": (1,)}
    t = {k: (rng.normal(0, 1 / np.sqrt(s[0]), s) if k not in "bd" else np.zeros(s)).astype(np.float32) for k, s in shapes.items()}
    m, v = ({k: np.zeros_like(p) for k, p in t.items()} for _ in range(2))
    step, batch = 0, 256
    for epoch in range(epochs):
        order = rng.permutation(len(y))
        rate = 0.01 * (1 - epoch / epochs) + 0.0005
        for i in range(0, len(order), batch):
            pick = np.sort(order[i : i + batch])
            sizes = begins[pick + 1] - begins[pick]
            inner = np.concatenate([[0], np.cumsum(sizes)])
            rows_at = np.repeat(begins[pick] - inner[:-1], sizes) + np.arange(inner[-1])
            g = _gradients(t, x[rows_at], inner, y[pick])
            step += 1
            for k in t:
                grad = g[k] + 1e-4 * t[k]
                m[k], v[k] = 0.9 * m[k] + 0.1 * grad, 0.999 * v[k] + 0.001 * grad * grad
                t[k] = t[k] - (rate * (m[k] / (1 - 0.9**step)) / (np.sqrt(v[k] / (1 - 0.999**step)) + 1e-8)).astype(np.float32)
    return Model(mean, scale, t)


def score(docs: DataFrame, model: Model, name: str = "score") -> DataFrame:
    """``docs`` with a score column of that name; the text must be in column text."""
    handed = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, "text"):
            values = handed.value.score(batch.column("text")).astype(np.float64)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(values)], [*batch.schema.names, name])

    return docs.mapInArrow(run, StructType([*docs.schema.fields, StructField(name, DoubleType())]))


def _held_out() -> Column:
    return F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(5)) == 0


def op2_quality_mil(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir).select("doc_id", "text")
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").select("doc_id", "quality")
    model = fit(training_sample(docs, labels, "quality", ~_held_out(), FIT_ROWS))
    return score(docs, model).select(
        "doc_id",
        F.coalesce(_held_out(), F.lit(False)).alias("held_out"),
        "score",
        (F.col("score") >= CUTOFF).cast("int").alias("predicted"),
    )
