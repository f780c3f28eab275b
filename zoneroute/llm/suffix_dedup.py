"""Removal of repeated substrings by suffix arrays that are built by external induced sorting.

Every ``LENGTH``-byte string that also starts earlier in the corpus is covered and removed. A string's owner is its least-hashed
``GRAM``-byte gram (the first, if several are equal): equal strings have equal owners at equal places. The strings
that one occurrence of a gram owns start side by side, so together they are one stretch of text, of less than 2 * ``LENGTH`` bytes.

1. Grams that own strings at one place only can't repeat; a count by gram drops them (nothing else is dropped).
2. Equal stretches are the same strings: the earliest stands for all, and all the others are repeats as a whole. Neighbouring repeats
   of one text in one slice become one interval at once, so that a run of one byte costs no more than other text.
3. The stretches are dealt to shards by gram. A shard's stretches, joined by separators, are sorted as suffixes together with
   the lengths of common prefixes (``induced_sort``); of each run of common prefixes of ``LENGTH`` or more all but the earliest start
   are repeats. The stretches of a gram that has more than ``HOT_BYTES`` of them are cut into tiles of ``TILE`` strings first and dealt by
   what all strings of a tile share; equal tiles are told apart before sorting, a tile that meets no other is done, and
   where a tile is hot again its strings are dealt one by one.
4. Repeats return to their documents as intervals, which are merged and cut out.

Texts are searched in windows, shards are sorted with arrays in files beyond a bound (in the shared folder where tasks can open
files there, else where Spark spills), so neither a long text nor a large shard has to fit into memory.

Defined results: null and empty texts have no bytes; rows without doc_id come before all others; rows with equal doc_id are
ordered by their texts' hash; of equal rows the first stays and the others go as a whole; texts shorter than ``LENGTH`` lose nothing.
"""

from __future__ import annotations

import os
import shutil
import tempfile
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from zoneroute.llm.arrow_text import buffers, inverse_powers, mix, pieces, prefix_hash, range_hash, seeded, slices
from zoneroute.llm.induced_sort import Scratch, blocks, sorted_suffixes
from zoneroute.llm.session_io import TEXT_ROWS, documents, home, stored

LENGTH = 100
GRAM = 40
TILE = 8
SHARD_BYTES = 2 << 20
HOT_BYTES = 1 << 18
#: An array of a shard that exceeds this lies in a file.
ARRAY_BYTES = 32 << 20


# --- from texts to stretches and back -------------------------------------------------------------------------------------


def stretches(column: pa.Array) -> Iterator[dict[str, np.ndarray]]:
    """For each run of strings with one owner: row, begin, end and own (the gram's place) in the row, gram, equal (a hash of the stretch
    and the gram's place in it), and the piece's bytes with at (the stretch's place there). A piece's border may cut a stretch in two."""
    for piece in pieces(column, overlap=LENGTH - 1):
        data, offsets = piece.data, piece.offsets
        n = len(data)
        if n < LENGTH:
            continue
        starts = np.concatenate([np.arange(a, b - LENGTH + 1) for a, b in zip(offsets[:-1], offsets[1:]) if b - a >= LENGTH] or [np.zeros(0, np.int64)])
        if not len(starts):
            continue
        prefix = prefix_hash(data)
        value = mix((prefix[GRAM:] - prefix[:-GRAM]) * inverse_powers(n)[: n - GRAM + 1])
        owner = _least_in_windows(value, LENGTH - GRAM + 1)[starts]
        head = np.append(True, (owner[1:] != owner[:-1]) | (starts[1:] != starts[:-1] + 1))
        first = np.flatnonzero(head)
        begin, end = starts[first], starts[np.append(first[1:], len(starts)) - 1] + LENGTH
        row = np.searchsorted(offsets, begin, side="right") - 1
        equal = mix(range_hash(prefix, begin, end) + (owner[first] - begin).astype(np.uint64) * seeded(5))
        shift = piece.base[row] - offsets[row]
        yield {
            "row": piece.rows[row], "begin": begin + shift, "end": end + shift, "own": owner[first] + shift, "gram": value[owner[first]].view(np.int64), "equal": equal.view(np.int64),
            "at": begin, "prefix": prefix, "data": data,
        }


def tiles(s: dict[str, np.ndarray], chosen: np.ndarray, width: int) -> dict[str, np.ndarray]:
    """The chosen stretches cut into tiles of at most ``width`` strings, by how far a string starts before its gram: at (place in the piece),
    begin (in the row), size, key (a hash of what all strings of a tile share, and of its place), of (the stretch). Equal strings fall into tiles of one key."""
    span = LENGTH - GRAM + 1
    parts = {k: [] for k in ("at", "begin", "size", "key", "of")}
    gram_at = s["own"][chosen] - s["begin"][chosen]  # strings start from 0 to count - 1 behind the stretch's begin
    count = s["end"][chosen] - s["begin"][chosen] - LENGTH + 1
    for low in range(0, span, width):
        high = min(span, low + width)
        first = np.maximum(0, gram_at - high + 1)
        last = np.minimum(count - 1, gram_at - low)
        some = np.flatnonzero(first <= last)
        at = s["at"][chosen][some]
        # all strings of the tile hold the bytes from ``low`` before the gram to where the one that starts earliest may end
        core_a = at + gram_at[some] - low
        core_b = at + gram_at[some] - high + 1 + LENGTH
        parts["at"].append(at + first[some])
        parts["begin"].append(s["begin"][chosen][some] + first[some])
        parts["size"].append(last[some] - first[some] + LENGTH)
        parts["key"].append(mix(range_hash(s["prefix"], core_a, core_b) ^ seeded(200 + low)).view(np.int64))
        parts["of"].append(chosen[some])
    return {k: np.concatenate(v) if v else np.zeros(0, np.int64) for k, v in parts.items()}


_PLACE_BITS = 21


def _least_in_windows(value: np.ndarray, wanted: int) -> np.ndarray:
    """For each window the place of its least value, the first one of equals; values count by their leading 43 bits."""
    n = len(value)
    short = n < 1 << _PLACE_BITS
    low = np.uint64((1 << _PLACE_BITS) - 1)
    best = value & ~low
    if short:  # value and place in one number
        best = best | np.arange(n, dtype=np.uint64)
    at = None if short else np.arange(n)
    width = 1
    while width < wanted:
        shift = min(width, wanted - width)
        if short:
            best = np.minimum(best[:-shift], best[shift:])
        else:
            take = best[:-shift] <= best[shift:]
            best, at = np.where(take, best[:-shift], best[shift:]), np.where(take, at[:-shift], at[shift:])
        width += shift
    return (best & low).astype(np.int64) if short else at


BITMAP_BITS = 27


def _bitmap(keys: DataFrame, column: str) -> np.ndarray:
    """A bit for the leading bits of each key: 16 MB on the driver and in each task, whatever the number of keys."""
    place = F.shiftrightunsigned(column, 64 - BITMAP_BITS)
    words = keys.select(place.alias("_p")).select(F.shiftright("_p", 6).cast("int").alias("word"), F.expr("shiftleft(1L, cast(_p & 63 as int))").alias("bit"))
    rows = words.groupBy("word").agg(F.bit_or("bit").alias("bits")).toArrow()
    out = np.zeros(1 << (BITMAP_BITS - 6), np.int64)
    if rows.num_rows:
        out[rows.column("word").to_numpy()] = rows.column("bits").to_numpy()
    return out


def _marked(bitmap: np.ndarray, keys: np.ndarray) -> np.ndarray:
    place = keys.view(np.uint64) >> np.uint64(64 - BITMAP_BITS)
    return (bitmap[(place >> np.uint64(6)).astype(np.int64)] >> (place & np.uint64(63)).astype(np.int64)) & 1 == 1


def repeated_intervals(docs: DataFrame, text: str = "text") -> DataFrame:
    """(d, text_hash, begin, end): bytes of rows (d, text_hash, text) that a string with an earlier start covers; they may overlap."""
    spark = docs.sparkSession

    def grams(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, text):
            for s in stretches(batch.column(text)):
                unique, count = np.unique(s["gram"], return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(unique), pa.array(np.minimum(count, 2).astype(np.int64))], names=["gram", "n"])

    again = docs.select(text).mapInArrow(grams, "gram long, n long").groupBy("gram").agg(F.sum("n").alias("n")).filter("n > 1")
    marked = spark.sparkContext.broadcast(_bitmap(again, "gram"))

    def found(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, text):
            for s in stretches(batch.column(text)):
                keep = _marked(marked.value, s["gram"])
                s = {k: s[k][keep] for k in ("row", "begin", "end", "gram", "equal")}
                d, name = (batch.column(c).to_numpy()[s["row"]] for c in ("d", "text_hash"))
                # of equal stretches here only the earliest can be the first of all
                order = np.lexsort((s["begin"], name, d, s["equal"], s["gram"]))
                later = np.zeros(len(order), bool)
                later[order[1:]] = (s["gram"][order[1:]] == s["gram"][order[:-1]]) & (s["equal"][order[1:]] == s["equal"][order[:-1]])
                one = ~later
                gone = {k: v[later] for k, v in (("row", s["row"]), ("begin", s["begin"]), ("end", s["end"]), ("d", d), ("name", name))}
                head = np.append(True, (gone["row"][1:] != gone["row"][:-1]) | (gone["begin"][1:] > gone["end"][:-1])) if later.any() else np.zeros(0, bool)
                first = np.flatnonzero(head)
                end = gone["end"][np.append(first[1:], len(head)) - 1] if len(first) else gone["end"]
                spread = mix(gone["d"][first].view(np.uint64) * seeded(9) + gone["begin"][first].astype(np.uint64)).view(np.int64)
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array(np.concatenate([s["gram"][one], spread])),
                        pa.array(np.concatenate([s["equal"][one], np.zeros(len(first), np.int64)])),
                        pa.array(np.concatenate([d[one], gone["d"][first]])),
                        pa.array(np.concatenate([name[one], gone["name"][first]])),
                        pa.array(np.concatenate([s["begin"][one], gone["begin"][first]]).astype(np.int64)),
                        pa.array(np.concatenate([s["end"][one] - s["begin"][one], gone["begin"][first] - end]).astype(np.int64)),
                    ],
                    names=["gram", "equal", "d", "text_hash", "begin", "size"],
                )

    kinds = "gram long, equal long, d long, text_hash long, begin long, size long"  # size is negative for what is a repeat already
    places = docs.select("d", "text_hash", text).mapInArrow(found, kinds)
    dealt = places.repartition("gram").sortWithinPartitions("gram", "equal", "d", "text_hash", "begin")
    told = stored(dealt.mapInArrow(_first_and_later, "gram long, equal long, d long, text_hash long, begin long, end long"), "places", TEXT_ROWS * 10)
    marked.unpersist()
    later = told.filter("gram is null").select("d", "text_hash", "begin", "end")
    wanted = told.filter("gram is not null")
    wanted_bits = spark.sparkContext.broadcast(_bitmap(wanted.select("equal", "d", "begin").mapInArrow(_keyed, "k long"), "k"))
    weight = wanted.groupBy("gram").agg(F.sum(F.col("end") - F.col("begin")).alias("bytes"))
    sums = weight.agg(F.sum("bytes").alias("all"), F.coalesce(F.max("bytes"), F.lit(0)).alias("most")).first()
    shards = max(1, -(-(sums["all"] or 0) // SHARD_BYTES))
    any_hot = sums["most"] > HOT_BYTES
    hot_bits = spark.sparkContext.broadcast(_bitmap(weight.filter(F.col("bytes") > HOT_BYTES), "gram") if any_hot else None)

    def cut_out(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """The wanted stretches, whole or (of hot grams) in tiles; the few others that share a bit with one are true stretches too, and do no harm."""
        for batch in slices(batches, text):
            d_all, names = batch.column("d").to_numpy(), batch.column("text_hash").to_numpy()
            for s in stretches(batch.column(text)):
                d = d_all[s["row"]]
                keep = np.flatnonzero(_marked(wanted_bits.value, _place_keys(s["equal"], d, s["begin"])))
                if not len(keep):
                    continue
                hot = _marked(hot_bits.value, s["gram"][keep]) if hot_bits.value is not None else np.zeros(len(keep), bool)
                cold = keep[~hot]
                t = tiles(s, keep[hot], TILE)
                of = np.concatenate([cold, t["of"]])
                at = np.concatenate([s["at"][cold], t["at"]])
                size = np.concatenate([(s["end"] - s["begin"])[cold], t["size"]])
                cuts = [s["data"][a : a + n].tobytes() for a, n in zip(at, size)]
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array(np.concatenate([s["gram"][cold], t["key"]])), pa.array(np.repeat([False, True], [len(cold), len(t["of"])])), pa.array(d[of]), pa.array(names[s["row"][of]]),
                        pa.array(np.concatenate([s["begin"][cold], t["begin"]]).astype(np.int64)), pa.array(cuts, pa.binary()),
                    ],
                    names=["gram", "tile", "d", "text_hash", "begin", "stretch"],
                )

    cuts = docs.select("d", "text_hash", text).mapInArrow(cut_out, "gram long, tile boolean, d long, text_hash long, begin long, stretch binary")
    out = later
    if any_hot:
        cuts = stored(cuts, "cuts", TEXT_ROWS)
        seconds, firsts = _equal_tiles(cuts.filter("tile"))
        hot_again = firsts.groupBy("gram").agg(F.sum(F.length("stretch")).alias("bytes")).filter(F.col("bytes") > HOT_BYTES).select("gram")
        hot_again = stored(hot_again, "hot")
        if not hot_again.isEmpty():  # strings one by one
            strings = F.posexplode(F.expr(f"transform(sequence(1, length(stretch) - {LENGTH} + 1), i -> substring(stretch, i, {LENGTH}))")).alias("o", "stretch")
            single = firsts.join(hot_again, "gram", "left_semi").select("d", "text_hash", strings, "begin").select(F.xxhash64("stretch").alias("gram"), "d", "text_hash", (F.col("begin") + F.col("o")).alias("begin"), "stretch")
            out = out.unionByName(_equal_tiles(single)[0])
            firsts = firsts.join(hot_again, "gram", "left_anti")
        out = out.unionByName(seconds)
        cuts = cuts.filter("not tile").drop("tile").unionByName(firsts)
    else:
        cuts = cuts.drop("tile")
    deals = max(1, min(shards, 4 * int(spark.conf.get("spark.sql.shuffle.partitions"))))
    sharded = cuts.withColumn("shard", F.pmod("gram", F.lit(shards))).repartition(deals, "shard").sortWithinPartitions("shard").select("shard", "d", "text_hash", "begin", "stretch")
    place = home(spark)
    folder = place.removeprefix("file://").removeprefix("file:") if place.startswith(("/", "file:")) else None
    return out.unionByName(sharded.mapInArrow(lambda batches: _sorted_shards(batches, folder), "d long, text_hash long, begin long, end long"))


def _equal_tiles(rows: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Repeats (d, text_hash, begin, end) among equal rows (gram, d, text_hash, begin, stretch), and the first of each that shares its gram with others."""
    rows = rows.select("gram", "stretch", F.struct("d", "text_hash", "begin").alias("at"))
    least = stored(rows.groupBy("gram", "stretch").agg(F.min("at").alias("first")), "tiles")
    later = rows.join(least, ["gram", "stretch"]).filter(F.col("at") != F.col("first")).select("at.d", "at.text_hash", "at.begin", (F.col("at.begin") + F.length("stretch")).alias("end"))
    several = least.groupBy("gram").count().filter("count > 1").select("gram")
    return later, least.join(several, "gram", "left_semi").select("gram", "first.*", "stretch")


def _place_keys(equal: np.ndarray, d: np.ndarray, begin: np.ndarray) -> np.ndarray:
    return mix(equal.view(np.uint64) + d.view(np.uint64) * np.uint64(_D_FACTOR) + begin.astype(np.uint64) * np.uint64(_B_FACTOR)).view(np.int64)


def _keyed(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        yield pa.RecordBatch.from_arrays([pa.array(_place_keys(*(batch.column(c).to_numpy() for c in ("equal", "d", "begin"))))], names=["k"])


_D_FACTOR = 1_000_003
_B_FACTOR = 65_537


def _first_and_later(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """From places sorted by (gram, equal, place): the first of each stretch whose gram has several (with its gram), and all later ones (gram null).

    Only the last first place waits for the next batch, so a group of any size passes through.
    """
    waiting: np.ndarray | None = None  # gram, equal, d, text_hash, begin, size of the last first place
    given = True
    for batch in batches:
        rows = np.stack([batch.column(c).to_numpy() for c in ("gram", "equal", "d", "text_hash", "begin", "size")])
        apart = rows[5] < 0
        out_later = [rows[:, apart]]
        rows = rows[:, ~apart]
        n = rows.shape[1]
        firsts = np.zeros((6, 0), np.int64)
        if n:
            new = np.ones(n, bool)
            new[1:] = (rows[0, 1:] != rows[0, :-1]) | (rows[1, 1:] != rows[1, :-1])
            if waiting is not None:
                new[0] = rows[0, 0] != waiting[0] or rows[1, 0] != waiting[1]
            out_later.append(rows[:, ~new])
            firsts = rows[:, new]
            if waiting is not None:
                firsts = np.concatenate([waiting[:, None], firsts], axis=1)
            told = np.zeros(firsts.shape[1], bool)
            same = firsts[0, 1:] == firsts[0, :-1]
            told[1:] |= same
            told[:-1] |= same
            if waiting is not None and given:
                told[0] = False
            keeps = firsts[:, -1].copy()
            kept_given = bool(told[-1]) or (firsts.shape[1] == 1 and waiting is not None and given)
            firsts, waiting, given = firsts[:, told], keeps, kept_given
        later = np.concatenate(out_later, axis=1)
        begin = np.concatenate([firsts[4], later[4]])
        size = np.abs(np.concatenate([firsts[5], later[5]]))
        grams = pa.concat_arrays([pa.array(firsts[0]), pa.nulls(later.shape[1], pa.int64())])
        equals = pa.concat_arrays([pa.array(firsts[1]), pa.nulls(later.shape[1], pa.int64())])
        d, name = (np.concatenate([firsts[k], later[k]]) for k in (2, 3))
        yield pa.RecordBatch.from_arrays([grams, equals, pa.array(d), pa.array(name), pa.array(begin), pa.array(begin + size)], names=["gram", "equal", "d", "text_hash", "begin", "end"])


def _sorted_shards(batches: Iterable[pa.RecordBatch], folder: str | None) -> Iterator[pa.RecordBatch]:
    """Repeats inside each shard; rows come shard by shard."""
    shard: Shard | None = None
    try:
        for batch in batches:
            number = batch.column("shard").to_numpy()
            heads = np.append(np.flatnonzero(np.append(True, number[1:] != number[:-1])), len(number)) if len(number) else [0]
            for a, b in zip(heads[:-1], heads[1:]):
                if shard is None or shard.number != number[a]:
                    if shard is not None:
                        yield from shard.repeats()
                        shard.close()
                    shard = Shard(int(number[a]), folder)
                shard.add(batch.slice(a, b - a))
        if shard is not None:
            yield from shard.repeats()
    finally:
        if shard is not None:
            shard.close()


class Shard:
    """Stretches of one shard, gathered in files, and the repeats among their strings."""

    def __init__(self, number: int, folder: str | None, bound: int = ARRAY_BYTES):
        self.number = number
        if folder:
            os.makedirs(folder, exist_ok=True)
        self.folder = tempfile.mkdtemp(prefix="shard-", dir=folder)
        self.work = Scratch(self.folder, bound)
        self.files = {c: open(f"{self.folder}/{c}", "wb") for c in ("text", "d", "text_hash", "begin", "size")}

    def add(self, batch: pa.RecordBatch) -> None:
        for column in ("d", "text_hash", "begin"):
            self.files[column].write(np.ascontiguousarray(batch.column(column).to_numpy()).tobytes())
        data, offsets = _binary(batch.column("stretch"))
        sizes = np.diff(offsets)
        # a separator behind each stretch
        out = np.ones(len(data) + len(sizes), np.uint16)
        out[np.arange(len(data)) + np.repeat(np.arange(len(sizes)), sizes)] = data.astype(np.uint16) + 2
        self.files["text"].write(out.tobytes())
        self.files["size"].write(sizes.astype(np.int64).tobytes())

    def close(self) -> None:
        for file in self.files.values():
            file.close()
        shutil.rmtree(self.folder, ignore_errors=True)

    def _read(self, column: str, kind: type) -> np.ndarray:
        """What was gathered: in memory within the bound, else as a view of its file."""
        self.files[column].flush()
        path = f"{self.folder}/{column}"
        return np.fromfile(path, kind) if os.path.getsize(path) <= self.work.bound else np.memmap(path, kind, mode="r")

    def repeats(self) -> Iterator[pa.RecordBatch]:
        """(d, text_hash, begin, end): runs of strings that start earlier elsewhere in the shard."""
        self.files["text"].write(np.zeros(1, np.uint16).tobytes())
        text = self._read("text", np.uint16)
        d, name, begin, size = (self._read(c, np.int64) for c in ("d", "text_hash", "begin", "size"))
        at = self.work.array(len(size), np.int64)
        total = 0
        for a, b in blocks(len(size)):
            sums = np.cumsum(size[a:b] + 1)
            at[a:b] = total + sums - (size[a:b] + 1)
            total += int(sums[-1])
        order, prefixes = sorted_suffixes(text, 258, self.work, LENGTH)
        gone = self.work.array(len(text), np.uint8, 0)
        run, open_run, best = 0, -1, None  # the run that may go on in the next block, and the earliest place in it: (d, text_hash, begin, start)
        for a, b in blocks(len(text)):
            start = order[a:b].astype(np.int64)
            ids = run + np.cumsum(prefixes[a:b] < LENGTH)
            run = int(ids[-1])
            which = np.searchsorted(at, start, side="right") - 1
            good = start - at[which] <= size[which] - LENGTH
            start, ids, which = start[good], ids[good], which[good]
            if not len(start):
                continue
            several = np.append(False, ids[1:] == ids[:-1])
            several[:-1] |= several[1:]
            several[0] |= ids[0] == open_run
            several[-1] = True  # its run may go on
            start, ids, which = start[several], ids[several], which[several]
            place = begin[which] + start - at[which]
            if best is not None and ids[0] != open_run:
                best = None
            gone[start] = 1
            by = np.lexsort((place, name[which], d[which], ids))
            heads = np.flatnonzero(np.append(True, ids[by][1:] != ids[by][:-1]))
            first = by[heads]
            keep = start[first]
            if best is not None:
                now = (int(d[which[first[0]]]), int(name[which[first[0]]]), int(place[first[0]]), int(start[first[0]]))
                if best[:3] <= now[:3]:
                    keep = np.append(keep[1:], best[3])
                else:
                    gone[best[3]] = 1
            gone[keep] = 0
            f = first[-1]
            if best is not None and len(heads) == 1:
                best = min(best, now)
            else:
                best = (int(d[which[f]]), int(name[which[f]]), int(place[f]), int(start[f]))
            open_run = int(ids[by[-1]])
        # side by side in one stretch they are one interval; what a block's border cuts is merged later
        for a, b in blocks(len(text)):
            hit = np.flatnonzero(gone[a:b]) + a
            if not len(hit):
                continue
            which = np.searchsorted(at, hit, side="right") - 1
            first = np.flatnonzero(np.append(True, (hit[1:] != hit[:-1] + 1) | (which[1:] != which[:-1])))
            last = np.append(first[1:], len(hit)) - 1
            row = which[first]
            low, high = begin[row] + hit[first] - at[row], begin[row] + hit[last] - at[row] + LENGTH
            yield pa.RecordBatch.from_arrays([pa.array(d[row]), pa.array(name[row]), pa.array(low.astype(np.int64)), pa.array(high.astype(np.int64))], names=["d", "text_hash", "begin", "end"])


def _binary(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    column = column.cast(pa.large_binary())
    _, ends, data = column.buffers()
    offsets = np.frombuffer(ends, np.int64, count=len(column) + 1, offset=8 * column.offset)
    return (np.frombuffer(data, np.uint8)[offsets[0] : offsets[-1]] if data is not None else np.zeros(0, np.uint8)), offsets - offsets[0]


def remove_repeats(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """key, n_bytes, n_removed, n_spans, kept (binary); one row per row of ``docs``."""
    named = docs.select(key, text, F.coalesce(F.col(key).cast("long"), F.lit(-(2**63))).alias("d"), F.xxhash64(text).alias("text_hash"))
    if named.groupBy("d").agg(F.countDistinct("text_hash").alias("c"), F.count("*").alias("n")).filter("c > 1").isEmpty():
        named = named.withColumn("text_hash", F.lit(0).cast("long"))  # the id alone names a row's place
    again = stored(named.groupBy("d", "text_hash").count().filter("count > 1").select("d", "text_hash"), "again")
    repeated = not again.isEmpty()
    once = named
    if repeated:
        # a place of several rows is searched once; the further rows go as a whole
        several = named.join(again, ["d", "text_hash"], "left_semi").select("d", "text_hash", text)
        once = named.join(again, ["d", "text_hash"], "left_anti").select("d", "text_hash", text).unionByName(several.dropDuplicates(["d", "text_hash"]))
    spans = repeated_intervals(once.select("d", "text_hash", text), text)
    lists = spans.groupBy("d", "text_hash").agg(F.collect_list(F.struct("begin", "end")).alias("spans"))
    rows = named.join(lists, ["d", "text_hash"], "left").withColumn("copy", F.lit(False))
    if repeated:
        several = rows.join(again, ["d", "text_hash"], "left_semi")
        several = several.withColumn("copy", F.row_number().over(Window.partitionBy("d", "text_hash").orderBy(F.lit(1))) > 1)
        rows = rows.join(again, ["d", "text_hash"], "left_anti").unionByName(several)
    kind = dict(docs.dtypes)[key]

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, text):
            kept, numbers = [], []
            for value, spans, copy in zip(batch.column(text).to_pylist(), batch.column("spans"), batch.column("copy").to_pylist()):
                data = (value or "").encode("utf-8", "replace")
                if copy and len(data) >= LENGTH:
                    merged = [(0, len(data))]
                elif spans.is_valid:
                    flat = spans.values.flatten()
                    merged = _merged(flat[0].to_numpy(), flat[1].to_numpy())
                else:
                    merged = []
                parts, at = [], 0
                for a, b in merged:
                    parts.append(data[at:a])
                    at = b
                kept.append(b"".join([*parts, data[at:]]))
                numbers.append((len(data), len(data) - len(kept[-1]), len(merged)))
            n = np.array(numbers, np.int64).reshape(-1, 3)
            yield pa.RecordBatch.from_arrays([batch.column(key), pa.array(n[:, 0]), pa.array(n[:, 1]), pa.array(n[:, 2]), pa.array(kept, pa.binary())], names=[key, "n_bytes", "n_removed", "n_spans", "kept"])

    return rows.select(key, text, "spans", "copy").mapInArrow(run, f"`{key}` {kind}, n_bytes long, n_removed long, n_spans long, kept binary")


def _merged(begin: np.ndarray, end: np.ndarray) -> list[tuple[int, int]]:
    order = np.argsort(begin, kind="stable")
    begin, end = begin[order], np.maximum.accumulate(end[order])
    heads = np.flatnonzero(np.append(True, begin[1:] > end[:-1]))
    return list(zip(begin[heads].tolist(), end[np.append(heads[1:], len(end)) - 1].tolist()))


def op6_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = remove_repeats(documents(spark, sf_dir).select("doc_id", "text"))
    return stored(found.select("doc_id", "n_bytes", "n_removed", "n_spans", F.sha2("kept", 256).alias("kept_sha256")), "deduplicated", TEXT_ROWS)
