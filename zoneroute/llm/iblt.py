"""Document fingerprints: invertible Bloom lookup sketches over paragraph digests.

A paragraph ends at a line end, or inside a line behind a word whose hash says so (one in ``CUT_WORDS`` on average): a border depends
on the text beside it alone, so an insertion changes the paragraphs it touches and no others. A paragraph's digest is a hash
of its bytes and of how often the same paragraph stood before it in the text.

A sketch has three rows of cells; each digest is added to one cell a row (count, xor of digests, xor of check values). A fingerprint is
a sketch that holds all digests of its text and is wide enough to give them back, with their number, in base 64; equal texts
have equal fingerprints. Its cells fold to any smaller width, so two fingerprints are compared from their strings alone: folded to
the smaller width and subtracted, peeling recovers the differing digests; where that fails, both are read out, sketched
wider and subtracted again until it succeeds (``compare``; ``differences`` does the same for many pairs at once).

Likeness is shared over all digests (Jaccard), 1 for two empty texts. Defined results: null is an empty text; rows are ordered by
doc_id descending (no doc_id: last), equal ids by text; a single row is followed by itself; repeated rows stay, each
followed by the next. Long texts are read in runs that end between paragraphs, a paragraph longer than a run is cut there.
"""

from __future__ import annotations

import base64
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from zoneroute.llm.arrow_text import SLICE_BYTES, buffers, mix, prefix_hash, range_hash, seeded, slices, words
from zoneroute.llm.session_io import documents

BASE_WIDTH = 8
ROWS = 3
CUT_WORDS = 16
MOST_WIDTH = 1 << 40
_LOWEST = -(2**63)


def _paragraphs(data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """Where paragraphs begin in the bytes of some rows, the rows' own begins included."""
    begin, end, _ = words(data, offsets)
    if not len(begin):
        inner = np.zeros(0, np.int64)
    else:
        chosen = range_hash(prefix_hash(data), begin, end) % np.uint64(CUT_WORDS) == 0
        inner = begin[1:][chosen[:-1]]
    lines = np.flatnonzero(data == 10) + 1
    starts = np.unique(np.concatenate([inner, lines, offsets[:-1]]))
    return starts[starts < len(data)]


def paragraph_digests(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Digests of each row's paragraphs and where each row's begin (one more entry than rows)."""
    data, offsets = buffers(column)
    n = len(data)
    digests, rows = [np.zeros(0, np.uint64)], [np.zeros(0, np.int64)]

    def add(part: np.ndarray, at: np.ndarray, starts: np.ndarray, first: int) -> None:
        digests.append(range_hash(prefix_hash(part), starts, np.append(starts[1:], len(part))))
        rows.append(first + np.searchsorted(at, starts, side="right") - 1)

    if 0 < n <= 4 * SLICE_BYTES:
        add(data, offsets, _paragraphs(data, offsets), 0)
    elif n:
        for row, (a, b) in enumerate(zip(offsets[:-1].tolist(), offsets[1:].tolist())):
            while a < b:
                end = min(b, a + 2 * SLICE_BYTES)
                whole = np.array([0, end - a])
                starts = _paragraphs(data[a:end], whole)
                if end < b and len(starts) > 1:  # the last paragraph may go on
                    end = a + int(starts[-1])
                    starts = starts[:-1]
                add(data[a:end], np.array([0, end - a]), starts, row)
                a = end
    digest, row = np.concatenate(digests), np.concatenate(rows)
    order = np.lexsort((np.arange(len(digest)), digest, row))
    d, r = digest[order], row[order]
    fresh = np.ones(len(d), bool)
    fresh[1:] = (d[1:] != d[:-1]) | (r[1:] != r[:-1])
    place = np.arange(len(d))
    nth = place - np.maximum.accumulate(np.where(fresh, place, 0)) if len(d) else place
    out = np.empty_like(digest)
    out[order] = mix(d + nth.astype(np.uint64) * seeded(77))
    return out, np.searchsorted(row, np.arange(len(offsets)))


def _check(keys: np.ndarray) -> np.ndarray:
    return (mix(keys ^ seeded(91)) >> np.uint64(32)).astype(np.uint64)


def _cells(keys: np.ndarray, owner: np.ndarray, width: int) -> np.ndarray:
    """Flat cell numbers, one column for each row of cells."""
    base = owner.astype(np.int64) * (ROWS * width)
    return np.stack([base + k * width + (mix(keys ^ seeded(k)) & np.uint64(width - 1)).astype(np.int64) for k in range(ROWS)], axis=1)


class Sketches:
    """As many sketches of one width as there are owners."""

    def __init__(self, owners: int, width: int):
        self.width = width
        self.count = np.zeros(owners * ROWS * width, np.int64)
        self.key = np.zeros(owners * ROWS * width, np.uint64)
        self.check = np.zeros(owners * ROWS * width, np.uint64)

    def add(self, keys: np.ndarray, owner: np.ndarray, sign: np.ndarray | int = 1) -> None:
        if not len(keys):
            return
        cells = _cells(keys, owner, self.width).ravel()
        order = np.argsort(cells, kind="stable")
        cells = cells[order]
        heads = np.flatnonzero(np.append(True, cells[1:] != cells[:-1]))
        at = cells[heads]
        element = order // ROWS
        signs = np.broadcast_to(np.asarray(sign), keys.shape)
        self.count[at] += np.add.reduceat(signs[element], heads)
        self.key[at] ^= np.bitwise_xor.reduceat(keys[element], heads)
        self.check[at] ^= np.bitwise_xor.reduceat(_check(keys)[element], heads)

    def minus(self, other: Sketches) -> Sketches:
        out = Sketches(0, self.width)
        out.count, out.key, out.check = self.count - other.count, self.key ^ other.key, self.check ^ other.check
        return out

    def peel(self, owners: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Recovered digests, their owners, their signs, and which owners' sketches were emptied."""
        size = ROWS * self.width
        keys, whose, signs = [np.zeros(0, np.uint64)], [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
        while True:
            pure = np.flatnonzero((np.abs(self.count) == 1) & (self.check == _check(self.key)))
            if not len(pure):
                break
            pairs = np.stack([pure // size, self.key[pure].view(np.int64)], axis=1)
            _, first = np.unique(pairs, axis=0, return_index=True)
            pure = pure[first]
            owner, key, sign = pure // size, self.key[pure].copy(), self.count[pure].copy()
            keys.append(key)
            whose.append(owner)
            signs.append(sign)
            self.add(key, owner, -sign)
        left = (self.count != 0) | (self.key != 0) | (self.check != 0)
        return np.concatenate(keys), np.concatenate(whose), np.concatenate(signs), ~left.reshape(owners, size).any(axis=1)

    def of(self, owners: np.ndarray) -> Sketches:
        """A copy of some owners' cells."""
        size = ROWS * self.width
        out = Sketches(0, self.width)
        out.count, out.key, out.check = (x.reshape(-1, size)[owners].ravel() for x in (self.count, self.key, self.check))
        return out

    def folded(self, width: int) -> Sketches:
        """The same digests in fewer cells: a cell's place is the low bits of a hash, so cells with equal low bits fall together."""
        out = Sketches(0, width)
        parts = [x.reshape(-1, ROWS, self.width // width, width) for x in (self.count, self.key, self.check)]
        out.count, out.key, out.check = parts[0].sum(2).ravel(), np.bitwise_xor.reduce(parts[1], 2).ravel(), np.bitwise_xor.reduce(parts[2], 2).ravel()
        return out

    def packed(self, sizes: np.ndarray) -> list[str]:
        """Each owner's sketch as text: number of digests, width, counts (16 bits), xors (64 bits), checks (32 bits), little-endian."""
        shaped = [p.reshape(-1, ROWS * self.width) for p in (self.count.astype("<i2"), self.key.astype("<u8"), self.check.astype("<u4"))]
        head = self.width.to_bytes(6, "little")
        return [base64.b64encode(int(sizes[i]).to_bytes(6, "little") + head + b"".join(p[i].tobytes() for p in shaped)).decode() for i in range(len(sizes))]


def unpacked(fingerprint: str) -> tuple[Sketches, int]:
    """The sketch of a fingerprint and the number of its digests."""
    data = base64.b64decode(fingerprint)
    out = Sketches(0, int.from_bytes(data[6:12], "little"))
    cells, at = ROWS * out.width, 12
    out.count = np.frombuffer(data, "<i2", cells, at).astype(np.int64)
    out.key = np.frombuffer(data, "<u8", cells, at + 2 * cells).astype(np.uint64)
    out.check = np.frombuffer(data, "<u4", cells, at + 10 * cells).astype(np.uint64)
    return out, int.from_bytes(data[:6], "little")


def compare(a: str, b: str) -> tuple[set[int], set[int], float]:
    """Digests that only the first, and only the second, of two fingerprints holds, and the likeness of the two."""
    (left, n), (right, m) = unpacked(a), unpacked(b)
    width = min(left.width, right.width)
    keys, _, signs, clean = left.folded(width).minus(right.folded(width)).peel(1)
    if not clean[0]:
        held = [x.of(np.array([0])).peel(1)[0] for x in (left, right)]
        sets = [(k, np.array([0, len(k)])) for k in held]
        keys, _, signs = differences(sets[0], np.array([0]), sets[1], np.array([0]), np.array([2 * width]))
    like = likeness(np.array([n]), np.array([m]), np.array([len(keys)]))[0]
    return set(keys[signs > 0].tolist()), set(keys[signs < 0].tolist()), float(like)


def _gather(digests: np.ndarray, begins: np.ndarray, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Digests of the given rows, and the place of their row in ``rows``."""
    sizes = begins[rows + 1] - begins[rows]
    ends = np.cumsum(sizes)
    at = np.repeat(begins[rows] - (ends - sizes), sizes) + np.arange(ends[-1] if len(ends) else 0)
    return digests[at], np.repeat(np.arange(len(rows)), sizes)


def sketch(digests: np.ndarray, begins: np.ndarray, rows: np.ndarray, width: int = BASE_WIDTH) -> Sketches:
    out = Sketches(len(rows), width)
    out.add(*_gather(digests, begins, rows))
    return out


def full_sketches(a: tuple[np.ndarray, np.ndarray]) -> tuple[np.ndarray, list[str]]:
    """For each row the width at which its sketch gives back all its digests, and the fingerprint."""
    sizes = np.diff(a[1])
    widths = np.full(len(sizes), BASE_WIDTH)
    while (small := ROWS * widths * 2 < 3 * sizes).any():  # peeling wants a third more cells than digests, and some
        widths[small] *= 2
    out, todo = [""] * len(sizes), np.arange(len(sizes))
    while len(todo):
        failed = []
        for w in np.unique(widths[todo]).tolist():
            rows = todo[widths[todo] == w]
            made = sketch(*a, rows, w)
            clean = made.of(np.arange(len(rows))).peel(len(rows))[3]
            good = np.flatnonzero(clean)
            for row, text in zip(rows[good].tolist(), made.of(good).packed(sizes[rows[good]])):
                out[row] = text
            failed.append(rows[~clean])
        todo = np.concatenate(failed)
        widths[todo] *= 2
    return widths, out


def differences(a: tuple[np.ndarray, np.ndarray], a_rows: np.ndarray, b: tuple[np.ndarray, np.ndarray], b_rows: np.ndarray, widths: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Digests that differ between row a_rows[i] of ``a`` and row b_rows[i] of ``b``, the pair i of each, and the side (1 for a, -1 for b).

    Sketches of ``widths`` cells are subtracted and peeled; failed peelings retry with more cells.
    """
    total = np.diff(a[1])[a_rows] + np.diff(b[1])[b_rows]
    todo, width = np.arange(len(a_rows)), np.array(widths)
    found = [(np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(0, np.int64))]
    while len(todo):
        failed = []
        for w in np.unique(width[todo]).tolist():
            mine = todo[width[todo] == w]
            keys, owner, sign, clean = sketch(*a, a_rows[mine], w).minus(sketch(*b, b_rows[mine], w)).peel(len(mine))
            keep = clean[owner]
            found.append((keys[keep], mine[owner[keep]], sign[keep]))
            failed.append(mine[~clean])
        todo = np.concatenate(failed)
        enough = 2 ** np.ceil(np.log2(np.maximum(8, total[todo] / 2))).astype(int)
        width[todo] = np.maximum(2 * width[todo], enough)
        if len(todo) and width[todo].max() > MOST_WIDTH:
            raise RuntimeError("sketches do not peel")
    return tuple(np.concatenate(x) for x in zip(*found))


def likeness(a_size: np.ndarray, b_size: np.ndarray, differing: np.ndarray) -> np.ndarray:
    shared = (a_size + b_size - differing) / 2
    every = shared + differing
    return np.where(every > 0, shared / np.maximum(every, 1), 1.0)


def edited_text(text: str, following: str) -> str:
    half = len(text) // 2
    return text[: len(text) - half] + following[:half]


def _range_expression(bounds: list[int], column: str) -> str:
    """How many bounds are at most the column, as a balanced tree of comparisons."""

    def tree(lo: int, hi: int) -> str:
        if lo == hi:
            return str(lo)
        mid = (lo + hi) // 2
        return f"if({column} < {bounds[mid]}, {tree(lo, mid)}, {tree(mid + 1, hi)})"

    return tree(0, len(bounds))


def beside_next(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Rows dealt into ranges of the key and sorted descending inside them, each range closed by a copy of the next range's first row.

    Columns: key, text, _range, _extra. The texts move once; only range bounds and one key a range reach the driver.
    """
    spark = docs.sparkSession
    rows = docs.select(F.col(key), F.col(text), F.coalesce(F.col(key).cast("long"), F.lit(_LOWEST)).alias("_k"))
    ranges = min(2000, 4 * int(spark.conf.get("spark.sql.shuffle.partitions")))
    keys = rows.select("_k")
    cuts = sorted({int(b) for b in keys.approxQuantile("_k", [i / ranges for i in range(1, ranges)], 0.25 / ranges)} - {_LOWEST}) if ranges > 1 else []
    dealt = rows.withColumn("_range", F.expr(_range_expression(cuts, "_k")))
    heads = {r["_range"]: r["k"] for r in keys.withColumn("_range", F.expr(_range_expression(cuts, "_k"))).groupBy("_range").agg(F.max("_k").alias("k")).collect()}
    used = sorted(heads)
    closing = [(used[i], heads[used[i - 1]]) for i in range(len(used))]  # the lowest range is followed by the highest
    extra = spark.createDataFrame(closing or [(0, _LOWEST)], "_range int, _k long")
    closers = rows.join(F.broadcast(extra), "_k").select(*rows.columns, "_range", F.lit(True).alias("_extra"))
    both = dealt.withColumn("_extra", F.lit(False)).unionByName(closers)
    return both.repartition(int(spark.conf.get("spark.sql.shuffle.partitions")), "_range").sortWithinPartitions("_range", "_extra", F.desc("_k"), F.coalesce(text, F.lit(""))).select(key, text, "_range", "_extra")


def fingerprint_neighbours(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """key, n_chars, edited text, fingerprints of both, likeness to the edited text and to the next row's text, and the digests that the edit lost and gained."""
    kind = dict(docs.dtypes)[key]

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        carry = None
        for batch in slices(batches, text):
            table = pa.Table.from_batches([batch] if carry is None else [carry, batch]).combine_chunks()
            carry = batch.slice(batch.num_rows - 1, 1)
            out = _fingerprints(table, key, text)
            if out is not None:
                yield out

    return beside_next(docs, key, text).mapInArrow(run, f"`{key}` {kind}, n_chars long, edited string, fingerprint string, edited_fingerprint string, near_edited double, near_next double, lost array<long>, gained array<long>")


def _fingerprints(table: pa.Table, key: str, text: str) -> pa.RecordBatch | None:
    """Results of the rows that are followed, in the table, by a row of their own range."""
    part = table.column("_range").to_numpy()
    extra = table.column("_extra").to_numpy(zero_copy_only=False)
    here = np.flatnonzero((part[:-1] == part[1:]) & ~extra[:-1])
    # a range has several closing rows where ids repeat: only the first counts, and none is followed
    if not len(here):
        return None
    texts = [t or "" for t in table.column(text).to_pylist()]
    changed = [edited_text(texts[i], texts[i + 1]) for i in here]
    a = paragraph_digests(pa.array(texts, pa.large_string()))
    b = paragraph_digests(pa.array(changed, pa.large_string()))
    widths, fingerprints = full_sketches(a)
    edited_widths, edited_fingerprints = full_sketches(b)
    a_size, b_size = np.diff(a[1]), np.diff(b[1])
    keys, pair, side = differences(a, here, b, np.arange(len(here)), np.minimum(widths[here], edited_widths))
    _, pair_next, _ = differences(a, here, a, here + 1, np.minimum(widths[here], widths[here + 1]))
    d_edited, d_next = np.bincount(pair, minlength=len(here)), np.bincount(pair_next, minlength=len(here))

    def lists(sign: int) -> pa.Array:
        mine = np.flatnonzero(side == sign)
        by = mine[np.argsort(pair[mine], kind="stable")]
        ends = np.searchsorted(pair[by], np.arange(len(here) + 1))
        return pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(keys[by].view(np.int64)))

    return pa.RecordBatch.from_arrays(
        [
            table.column(key).combine_chunks().take(pa.array(here)),
            pa.array([len(texts[i]) for i in here], pa.int64()),
            pa.array(changed, pa.string()),
            pa.array([fingerprints[i] for i in here]),
            pa.array(edited_fingerprints),
            pa.array(likeness(a_size[here], b_size, d_edited)),
            pa.array(likeness(a_size[here], a_size[here + 1], d_next)),
            lists(1),
            lists(-1),
        ],
        names=[key, "n_chars", "edited", "fingerprint", "edited_fingerprint", "near_edited", "near_next", "lost", "gained"],
    )


def op8_iblt(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = fingerprint_neighbours(documents(spark, sf_dir))
    digest: Column = F.sha2(F.col("edited").cast("binary"), 256)
    return found.select("doc_id", "n_chars", digest.alias("edited_sha256"), "fingerprint", "edited_fingerprint", "near_edited", "near_next")
