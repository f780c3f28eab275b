"""Stupid-backoff language-model scores, computed relationally.

The model's units are words (runs of letters and digits, ASCII case ignored); an n-gram is ``ORDER`` of them, and a text is led by
``ORDER`` - 1 start signs. The score of an n-gram is its count over its context's count, or, where the corpus does not have it,
``BACKOFF`` times the score of its ending without the first word; a word that the corpus does not have counts as one in one
more than all its words. A document's score is the sum of the logarithms.

``backoff_scores`` scores a corpus by its own counts. Texts are dealt to groups by a hash, of about ``GROUP_BYTES`` each; a group sends each of
its different n-grams once, with its number in the group, to the bucket that the hash of the context names. A bucket (about as many n-grams
as ``GROUP_BYTES`` of text have) adds up the groups' numbers, by n-gram and by context, and sends them back in the order they came in; the
group reads its texts again and sums up their scores. What travels between a group and a bucket is one row of packed arrays each way, so
it grows with the text alone, and a frequent n-gram is one entry a group and makes no bucket large. Groups and buckets grow in number, not
in size. Inside a bucket an n-gram is named by 38 bits of its context's hash and 26 bits of its last word's.

``score_documents`` scores other texts by a corpus's tables, level by level. Defined results: null and empty text has no n-grams, score 0 and
mean 0; repeated rows are scored each for itself; all other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from zoneroute.llm.arrow_text import mix, seeded, slices, word_hashes
from zoneroute.llm.session_io import TEXT_ROWS, documents, even_labels, settings, stored

ORDER = 3
BACKOFF = 0.4
GROUP_BYTES = 16 << 20
LEAST_GROUPS = 32
_WORD_BITS = 26
_CONTEXT_BITS = 64 - _WORD_BITS
_START = seeded(31)
_CODEC = pa.Codec("zstd", compression_level=1)
_PARCEL = pa.schema([("p", pa.int32()), ("k", pa.int32()), ("g", pa.int32()), ("n", pa.int64()), ("a", pa.binary()), ("b", pa.binary())])
_PARCEL_TYPE = "p int, k int, g int, n long, a binary, b binary"


def _contexts(column: pa.Array) -> tuple[np.ndarray, np.ndarray, list[np.ndarray]]:
    """Word hashes, their rows, and for k = 0 .. ORDER - 1 a hash of the k words before each word (start signs before a text)."""
    hashes, row = word_hashes(column)
    first = np.searchsorted(row, row, side="left")
    place = np.arange(len(row)) - first
    context = np.zeros(len(row), np.uint64)
    out = [context]
    for k in range(1, ORDER):
        back = np.where(place >= k, hashes[np.maximum(np.arange(len(row)) - k, 0)], _START)
        context = mix(context * np.uint64(0x9E3779B97F4A7C15) + back * (seeded(40 + k) | np.uint64(1)) + np.uint64(k))
        out.append(context)
    return hashes, row, out


def _named(docs: DataFrame, key: str, text: str) -> DataFrame:
    """key, text and 128 bits that name a row (equal rows share them)."""
    return docs.select(F.col(key).alias("_key"), F.col(text).alias("_text"), F.xxhash64(key, text).alias("_r"), F.xxhash64(F.lit(7), text, key).alias("_q"))


def _packed(values: np.ndarray) -> bytes:
    """Whole numbers, all their low bytes first, then all their next bytes, and so on: small numbers leave nothing of the high ones."""
    return _CODEC.compress(np.ascontiguousarray(values.astype(np.uint64).view(np.uint8).reshape(-1, 8).T).tobytes(), asbytes=True)


def _opened(blob: bytes, n: int) -> np.ndarray:
    planes = np.frombuffer(_CODEC.decompress(blob, 8 * n, asbytes=True), np.uint8)
    return np.ascontiguousarray(planes.reshape(8, n).T).view(np.uint64).reshape(n)


def _runs(*sorted_columns: np.ndarray) -> np.ndarray:
    """Where equal rows of sorted columns begin."""
    n = len(sorted_columns[0])
    return np.flatnonzero(np.append(np.ones(min(n, 1), bool), np.any([c[1:] != c[:-1] for c in sorted_columns], axis=0)))


def _grouped(texts: pa.Table, buckets: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Of a group's texts: the row of each word, which of the group's different n-grams it ends, and these n-grams' buckets, names and numbers, in order."""
    rows, names, places, begin = [np.zeros(0, np.int64)], [np.zeros(0, np.uint64)], [np.zeros(0, np.int32)], 0
    for batch in slices(iter(texts.select(["_text"]).to_batches()), "_text"):
        hashes, row, contexts = _contexts(batch.column("_text"))
        context = contexts[-1]
        rows.append(row + begin)
        names.append((context << np.uint64(_WORD_BITS)) | (mix(hashes) >> np.uint64(_CONTEXT_BITS)))
        places.append((((context >> np.uint64(32)) * np.uint64(buckets)) >> np.uint64(32)).astype(np.int32))
        begin += batch.num_rows
    row, name, place = (np.concatenate(c) for c in (rows, names, places))
    by = np.argsort(name)
    by = by[np.argsort(place[by], kind="stable")]
    name, place = name[by], place[by]
    heads = _runs(place, name)
    sizes = np.diff(np.append(heads, len(by)))
    which = np.empty(len(by), np.int64)
    which[by] = np.repeat(np.arange(len(heads)), sizes)
    return row, which, place[heads], name[heads], sizes


def _sent(labels: np.ndarray) -> Callable[[pa.Table], pa.Table]:
    """A group's n-grams, one row for each bucket: label and number of the bucket, label of the group, n-grams as differences, numbers."""

    def run(texts: pa.Table) -> pa.Table:
        _, _, place, name, sizes = _grouped(texts, len(labels))
        cuts = np.append(_runs(place), len(place)) if len(place) else np.zeros(1, np.int64)
        rows = {c: [] for c in _PARCEL.names}
        for a, b in zip(cuts[:-1].tolist(), cuts[1:].tolist()):
            k = int(place[a])
            own = name[a:b]
            for c, value in zip(rows, (int(labels[k]), k, texts.column("g")[0].as_py(), b - a, _packed(np.diff(own, prepend=np.uint64(0))), _packed(sizes[a:b]))):
                rows[c].append(value)
        return pa.table(rows, schema=_PARCEL)

    return run


def _counted(parcels: pa.Table) -> pa.Table:
    """A bucket's rows, with each n-gram's number in the whole corpus, and how much larger that of its context is."""
    sizes = parcels.column("n").to_pylist()
    names = np.concatenate([np.cumsum(_opened(x.as_py(), n)) for x, n in zip(parcels.column("a"), sizes)])
    numbers = np.concatenate([_opened(x.as_py(), n) for x, n in zip(parcels.column("b"), sizes)])
    by = np.argsort(names, kind="stable")
    names, numbers = names[by], numbers[by]
    heads = _runs(names)
    total = np.add.reduceat(numbers, heads)
    context = names[heads] >> np.uint64(_WORD_BITS)
    firsts = _runs(context)
    held = np.repeat(np.add.reduceat(total, firsts), np.diff(np.append(firsts, len(heads))))
    times = np.diff(np.append(heads, len(names)))
    back, more = np.empty(len(names), np.uint64), np.empty(len(names), np.uint64)
    back[by], more[by] = np.repeat(total, times), np.repeat(held - total, times)
    ends = np.cumsum(sizes)
    parts = [(_packed(back[e - n : e]), _packed(more[e - n : e])) for e, n in zip(ends.tolist(), sizes)]
    return pa.table([*(parcels.column(c) for c in _PARCEL.names[:4]), pa.array([a for a, _ in parts], pa.binary()), pa.array([b for _, b in parts], pa.binary())], schema=_PARCEL)


def _summed(buckets: int, key: str) -> Callable[[pa.Table, pa.Table], pa.Table]:
    """Scores of a group's texts by what the buckets sent back."""

    def run(texts: pa.Table, parcels: pa.Table) -> pa.Table:
        row, which, place, _, _ = _grouped(texts, buckets)
        parcels = parcels.sort_by("k")
        sizes = parcels.column("n").to_pylist()
        if sum(sizes) != len(place):
            raise RuntimeError(f"a group has {len(place)} n-grams, and numbers of {sum(sizes)} came back")
        n, more = (np.concatenate([np.zeros(0, np.uint64), *(_opened(x.as_py(), k) for x, k in zip(parcels.column(c), sizes))]).astype(np.float64) for c in "ab")
        words = np.bincount(row, minlength=texts.num_rows)
        score = np.bincount(row, np.log(n / (n + more))[which], texts.num_rows) if len(row) else np.zeros(texts.num_rows)
        return pa.table([texts.column("_key"), pa.array(words, pa.int64()), pa.array(score), pa.array(score / np.maximum(words, 1))], names=[key, "n_words", "score", "mean_score"])

    return run


def backoff_scores(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """key, n_words, score, mean_score of each row, by the counts of all rows."""
    spark = docs.sparkSession
    size = docs.agg(F.sum(F.octet_length(text))).first()[0] or 0
    parts = max(LEAST_GROUPS, -(-size // GROUP_BYTES))
    labels = even_labels(spark, parts)
    group = F.get(F.lit(labels.tolist()), F.pmod(F.xxhash64(F.lit(5), key, text), F.lit(parts)).cast("int")).cast("int")
    # both uses are one exchange
    rows = docs.select(F.col(key).alias("_key"), F.col(text).alias("_text"), group.alias("g")).repartition(parts, "g")
    sent = rows.groupBy("g").applyInArrow(_sent(labels), _PARCEL_TYPE).repartition(parts, "p")
    back = sent.groupBy("p").applyInArrow(_counted, _PARCEL_TYPE).repartition(parts, "g")
    result = T.StructType([T.StructField(key, docs.schema[key].dataType), T.StructField("n_words", T.LongType()), T.StructField("score", T.DoubleType()), T.StructField("mean_score", T.DoubleType())])
    found = rows.groupBy("g").cogroup(back.groupBy("g")).applyInArrow(_summed(parts, key), result)
    with settings(spark, spark__sql__adaptive__coalescePartitions__enabled="false"):
        return stored(found, "scores", TEXT_ROWS)


def _finished(rows: DataFrame, sums: DataFrame, key: str) -> DataFrame:
    """Scores of all rows; sums hold each name's n-grams once for every row of that name."""
    names = rows.select("_key", "_r", "_q")
    repeats = names.groupBy("_r", "_q").agg(F.count("*").alias("_times"), F.first("_key").alias("_key"))
    whole = repeats.join(sums, ["_r", "_q"], "left")
    n = F.coalesce(F.expr("n div _times"), F.lit(0)).cast("long")
    out = whole.select(F.col("_key").alias(key), n.alias("n_words"), F.coalesce(F.col("score") / F.col("_times"), F.lit(0.0)).alias("score"), F.explode(F.sequence(F.lit(1), F.col("_times").cast("int"))).alias("_nth"))
    return out.select(key, "n_words", "score", F.when(F.col("n_words") > 0, F.col("score") / F.col("n_words")).otherwise(0.0).alias("mean_score"))


def _exploded(rows: DataFrame) -> DataFrame:
    """(_r, _q, g1, .., gk, c1, .., ck): for each word its n-grams and their contexts of all orders, as hashes."""
    levels = range(1, ORDER + 1)

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, "_text"):
            hashes, row, contexts = _contexts(batch.column("_text"))
            grams = [mix(c * np.uint64(0xD6E8FEB86659FD93) + hashes) for c in contexts]
            ids = [batch.column(c).to_numpy()[row] for c in ("_r", "_q")]
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in (*ids, *(g.view(np.int64) for g in grams), *(c.view(np.int64) for c in contexts))], names=["_r", "_q", *(f"g{k}" for k in levels), *(f"c{k}" for k in levels)])

    return rows.select("_text", "_r", "_q").mapInArrow(run, "_r long, _q long, " + ", ".join(f"{x}{k} long" for x in "gc" for k in levels))


def score_documents(docs: DataFrame, corpus: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """key, n_words, score, mean_score of each row of ``docs`` by the counts of ``corpus``; what it does not have backs off."""
    known = _exploded(_named(corpus, key, text))
    total = known.count()
    rows = _named(docs, key, text)
    asked = _exploded(rows)
    value, shorter = F.lit(-float(np.log(total + 1))) + (ORDER - 1) * float(np.log(BACKOFF)), ORDER - 1
    for k in range(1, ORDER + 1):
        counts = known.groupBy(f"g{k}").agg(F.count("*").alias(f"n{k}"))
        held = known.groupBy(f"c{k}").agg(F.count("*").alias(f"h{k}"))
        asked = asked.join(counts, f"g{k}", "left").join(held, f"c{k}", "left")
        value = F.when(F.col(f"n{k}").isNotNull(), F.log(F.col(f"n{k}") / F.col(f"h{k}")) + shorter * float(np.log(BACKOFF))).otherwise(value)
        shorter -= 1
    sums = stored(asked.groupBy("_r", "_q").agg(F.sum(value).alias("score"), F.count("*").alias("n")), "sums", TEXT_ROWS)
    return _finished(rows, sums, key)


def op7_lm_backoff(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = backoff_scores(documents(spark, sf_dir))
    return found.select("doc_id", "n_words", F.round("score", 6).alias("score"), F.round("mean_score", 6).alias("mean_score"))
