"""Similarity join of word-shingle sets (Jaccard) by chosen paths.

1. Texts with the same shingle set form one set; from here on a set is one record, with its number of copies.
2. Each record is embedded by ``COORDINATES`` minimum hashes, so that a coordinate is a shingle that similar sets tend to share.
3. A run starts all records at one root. A node of the tree samples one shared token, or two with the chance that makes 1/similarity
   on average, and sends each record to the child named by its token there. A node of at most ``BRUTE`` records is compared pair
   by pair; a larger one is split further. Before it is, its records meet the node's first record: one very close to it is done,
   as whatever is similar to it is rather close to that first record (triangle inequality), so that large groups of near copies
   end at once. All rather close pairs (at least ``CLOSE`` of the coordinates agree) join clusters. A node whose records are all
   tied into one cluster already, by way of first records of runs of its kind (checking or not), ends too.
4. Runs are independent: of the similar pairs that ``CHECK_RUNS`` further runs find, the share that the other runs found as well measures
   the recall of these. It is taken over the pairs of ``SAMPLE`` records; runs are repeated until it reaches ``TARGET``, and all of them count.
5. In each cluster every pair is compared exactly, in blocks of bounded size; links are counted there, not written out.

The result has one row per document with its class (connected texts; the least doc_id) and its number of links (other
documents at ``SIMILARITY`` or more, copies included). Defined results: null, empty and wordless texts have no shingles, link to
nothing and are classes of their own; texts shorter than the shingle width have one shingle of all their words; repeated
rows are copies; rows without doc_id are documents like others, and a class has no name (null) if none of its rows has an id.
"""

from __future__ import annotations

import itertools
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from zoneroute.llm.arrow_text import mix, seeded, shingle_hashes, slices
from zoneroute.llm.components import components
from zoneroute.llm.session_io import TEXT_ROWS, documents, fresh, stored

WORDS = 5
SIMILARITY = 0.8
COORDINATES = 128
TARGET = 0.995
RUNS, CHECK_RUNS, MOST_BATCHES = 8, 4, 20
SAMPLE = 1000
BRUTE = 48
FIRST_LEVELS, MORE_LEVELS = 5, 3
VERY_CLOSE = 0.85
CLOSE = 0.5
BLOCK_RECORDS = 1024
BLOCK_SHINGLES = 1 << 19


def shingle_sets(column: pa.Array, width: int = WORDS) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingle hashes, ordered by row and hash, and where each row's begin."""
    hashes, row = shingle_hashes(column, width)
    order = np.lexsort((hashes, row))
    hashes, row = hashes[order], row[order]
    fresh = np.ones(len(hashes), bool)
    fresh[1:] = (hashes[1:] != hashes[:-1]) | (row[1:] != row[:-1])
    hashes, row = hashes[fresh], row[fresh]
    return hashes, np.searchsorted(row, np.arange(len(column) + 1))


def _per_row(op: np.ufunc, values: np.ndarray, begins: np.ndarray, empty) -> np.ndarray:
    out = np.full(len(begins) - 1, empty, values.dtype)
    filled = np.flatnonzero(np.diff(begins))
    if len(filled):
        out[filled] = op.reduceat(values, begins[:-1][filled])
    return out


def set_names(hashes: np.ndarray, begins: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """128 bits that name a set, whatever its order."""
    return tuple(mix(_per_row(np.add, mix(hashes ^ seeded(k)), begins, np.uint64(0)) + np.diff(begins).astype(np.uint64)).view(np.int64) for k in (301, 302))


def minimum_hashes(hashes: np.ndarray, begins: np.ndarray) -> np.ndarray:
    rows = len(begins) - 1
    if len(hashes) > _HASHES_AT_ONCE and rows:  # a long text: the least of the least of its parts
        out = np.empty((rows, COORDINATES), np.uint32)
        for r in range(rows):
            a, b = int(begins[r]), int(begins[r + 1])
            cuts = np.unique(np.append(np.arange(a, b, _HASHES_AT_ONCE), b))
            parts = [minimum_hashes(hashes[x:y], np.array([0, y - x])) for x, y in zip(cuts[:-1], cuts[1:])]
            out[r] = np.minimum.reduce(np.concatenate(parts)) if parts else 0
        return out
    out = np.empty((rows, COORDINATES), np.uint32)
    for k in range(COORDINATES):
        out[:, k] = _per_row(np.minimum, ((hashes * (seeded(1000 + k) | np.uint64(1))) >> np.uint64(32)).astype(np.uint32), begins, np.uint32(0))
    return out


_HASHES_AT_ONCE = 1 << 20


def signatures(docs: DataFrame, key: str, text: str) -> DataFrame:
    """key, text_hash, name_a, name_b, shingles, sketch, mini; one row per document."""
    kind = dict(docs.dtypes)[key]

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, text):
            hashes, begins = shingle_sets(batch.column(text))
            a, b = set_names(hashes, begins)
            sketch = minimum_hashes(hashes, begins)
            packed = pa.array([r.tobytes() for r in sketch], pa.binary())
            mini = pa.array([r.tobytes() for r in small_sketches(sketch)], pa.binary())
            yield pa.RecordBatch.from_arrays([batch.column(key), batch.column("text_hash"), pa.array(a), pa.array(b), pa.array(np.diff(begins).astype(np.int64)), packed, mini], names=[key, "text_hash", "name_a", "name_b", "shingles", "sketch", "mini"])

    return docs.select(key, text, F.xxhash64(text).alias("text_hash")).mapInArrow(run, f"`{key}` {kind}, text_hash long, name_a long, name_b long, shingles long, sketch binary, mini binary")


def small_sketches(sketches: np.ndarray) -> np.ndarray:
    """Two bits of each coordinate, 32 coordinates a word: what travels with a record to every node it reaches."""
    bits = (sketches & np.uint32(3)).astype(np.uint64).reshape(len(sketches), -1, 32) << (np.arange(32, dtype=np.uint64) * np.uint64(2))
    return np.bitwise_or.reduce(bits, axis=2)


def likeness(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Estimated share of equal coordinates, row by row; a quarter of the different ones have equal bits by chance."""
    differ = x ^ y
    unequal = np.bitwise_count((differ | differ >> np.uint64(1)) & np.uint64(0x5555555555555555)).sum(1, dtype=np.int64)
    return 1 - unequal / COORDINATES / 0.75


def walk(sketches: np.ndarray, record: np.ndarray, state: np.ndarray, depth: int) -> tuple[np.ndarray, np.ndarray]:
    """Follows every (record, node) ``depth`` levels down; returns the records and the nodes they reach."""
    for _ in range(depth):
        coin = mix(state ^ seeded(7))
        # one coordinate always, a second with chance 1/SIMILARITY - 1
        second = (coin >> np.uint64(40)).astype(np.float64) < (1 / SIMILARITY - 1) * 2**24
        picks = [(record, state, (coin & np.uint64(COORDINATES - 1)).astype(np.int64))]
        other = ((coin >> np.uint64(16)) & np.uint64(COORDINATES - 1)).astype(np.int64)
        second &= other != picks[0][2]
        picks.append((record[second], state[second], other[second]))
        record = np.concatenate([p[0] for p in picks])
        state = np.concatenate([mix(s * np.uint64(3) + mix(c.astype(np.uint64) << np.uint64(32) | sketches[r, c])) for r, s, c in picks])
    return record, state


def _sketches(part: pa.RecordBatch) -> np.ndarray:
    return np.frombuffer(b"".join(part.column("sketch").to_pylist()), np.uint32).reshape(-1, COORDINATES)


def _minis(part: pa.RecordBatch | pa.Table, column: str = "mini") -> np.ndarray:
    return np.frombuffer(b"".join(part.column(column).to_pylist()), np.uint64).reshape(-1, COORDINATES // 32)


def first_buckets(sets: DataFrame, runs: range, levels: int, checking: int) -> DataFrame:
    """(bucket, check, node): the nodes that each set reaches from the roots of the runs; check tells the last ``checking`` runs."""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for begin in range(0, batch.num_rows, 4096):
                part = batch.slice(begin, 4096)
                node = part.column("node").to_numpy()
                for some, check in ((runs[: len(runs) - checking], False), (runs[len(runs) - checking :], True)):
                    if not len(some):
                        continue
                    roots = np.concatenate([np.full(len(node), seeded(50_000 + r)) for r in some])
                    record, state = walk(_sketches(part), np.tile(np.arange(len(node)), len(some)), roots, levels)
                    yield pa.RecordBatch.from_arrays([pa.array(state.view(np.int64)), pa.array(np.full(len(record), check)), pa.array(node[record])], names=["bucket", "check", "node"])

    return sets.select("node", "sketch").mapInArrow(run, "bucket long, check boolean, node long")


def _settle(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows of large buckets (buckets, check, node, first, sketch, mini, first_mini): links to the buckets' first record, and the others' next nodes.

    A record stands once for all buckets where it meets the same first record. Rows out: (bucket, check, node) of a child, or (first, node) of a link with bucket null.
    """
    for batch in batches:
        for begin in range(0, batch.num_rows, 4096):
            part = batch.slice(begin, 4096)
            node, first = (part.column(c).to_numpy() for c in ("node", "first"))
            buckets = part.column("buckets")
            counts, bucket = buckets.value_lengths().to_numpy(), buckets.flatten().to_numpy().view(np.uint64)
            check = part.column("check").to_numpy(zero_copy_only=False)
            share = likeness(_minis(part), _minis(part, "first_mini"))
            other = node != first
            link = np.flatnonzero(other & (share >= CLOSE))
            on = np.repeat(other & (share < VERY_CLOSE), counts)
            record, state = walk(_sketches(part), np.repeat(np.arange(len(node)), counts)[on], bucket[on], MORE_LEVELS)
            yield pa.RecordBatch.from_arrays(
                [
                    pa.concat_arrays([pa.nulls(len(link), pa.int64()), pa.array(state.view(np.int64))]), pa.array(np.concatenate([check[link], check[record]])), pa.array(np.concatenate([node[link], node[record]])),
                    pa.concat_arrays([pa.array(first[link]), pa.nulls(len(record), pa.int64())]),
                ],
                names=["bucket", "check", "node", "first"],
            )


def _brute_force(batches: Iterable[pa.RecordBatch], sampled: np.ndarray) -> Iterator[pa.RecordBatch]:
    """All pairs of each small bucket are compared. Rows (bucket, check, node, mini) come bucket by bucket.

    Rows out (u, v, check, kind): a forest that joins what rather close pairs join (kind 0), and the sample's similar pairs (kind 1).
    """
    held: pa.Table | None = None
    for batch in itertools.chain(batches, [None]):
        if batch is None:
            if held is not None and held.num_rows:
                yield _close_pairs(held, sampled)
            return
        table = pa.Table.from_batches([batch]) if held is None else pa.concat_tables([held, pa.Table.from_batches([batch])])
        bucket = table.column("bucket").to_numpy()
        if not len(bucket):
            continue
        # the last bucket may go on in the next batch
        other = np.flatnonzero(bucket != bucket[-1])
        end = int(other[-1]) + 1 if len(other) else 0
        if end:
            yield _close_pairs(table.slice(0, end), sampled)
        held = table.slice(end)


def _close_pairs(table: pa.Table, sampled: np.ndarray) -> pa.RecordBatch:
    bucket, node = table.column("bucket").to_numpy(), table.column("node").to_numpy()
    check = table.column("check").to_numpy(zero_copy_only=False) if isinstance(table.column("check"), pa.Array) else table.column("check").to_numpy()
    mini = _minis(table)
    heads = np.flatnonzero(np.append(True, bucket[1:] != bucket[:-1]))
    sizes = np.diff(np.append(heads, len(bucket)))
    left, right = [], []
    for size in np.unique(sizes[sizes > 1]).tolist():  # all buckets of one size together
        a, b = np.triu_indices(size, 1)
        of = heads[sizes == size]
        left.append((of[:, None] + a).ravel())
        right.append((of[:, None] + b).ravel())
    x, y = (np.concatenate(p) if p else np.zeros(0, np.int64) for p in (left, right))
    share = np.empty(len(x))
    for i in range(0, len(x), 1 << 16):
        share[i : i + (1 << 16)] = likeness(mini[x[i : i + (1 << 16)]], mini[y[i : i + (1 << 16)]])
    close = share >= CLOSE
    # every record points to the least place that is close to it, then to the least of what that points to: a forest of the close pairs
    root = np.arange(len(bucket))
    a, b = x[close], y[close]
    tree: list[tuple[np.ndarray, np.ndarray]] = []
    while len(a):
        ra, rb = root[a], root[b]
        apart = ra != rb
        a, b, ra, rb = a[apart], b[apart], ra[apart], rb[apart]
        if not len(a):
            break
        high, low = np.maximum(ra, rb), np.minimum(ra, rb)
        by = np.lexsort((low, high))
        first = by[np.append(True, high[by][1:] != high[by][:-1])]
        tree.append((a[first], b[first]))
        root[high[first]] = low[first]
        while (root[root] != root).any():
            root = root[root]
    u, v = (np.concatenate([t[k] for t in tree]) if tree else np.zeros(0, np.int64) for k in range(2))
    known = np.isin(node, sampled)
    shown = np.flatnonzero((share >= SIMILARITY) & (known[x] | known[y]))
    u, v, near = np.concatenate([u, x[shown]]), np.concatenate([v, y[shown]]), np.repeat(np.array([0, 1], np.int32), [len(u), len(shown)])
    return pa.RecordBatch.from_arrays([pa.array(node[u]), pa.array(node[v]), pa.array(check[u]), pa.array(near)], names=["u", "v", "check", "kind"])


def _tied(links: DataFrame) -> DataFrame:
    """(node, check, tie): the least first record that a record is linked to, or its first records are, by links (u: first, v, check); equal ties mean one cluster."""
    met = links.select(F.col("v").alias("node"), "check", F.col("u").alias("tie")).unionByName(links.select(F.col("u").alias("node"), "check", F.col("u").alias("tie")))
    ties = stored(met.groupBy("node", "check").agg(F.min("tie").alias("tie")), "ties")
    for _ in range(2):
        up = ties.select(F.col("node").alias("tie"), "check", F.col("tie").alias("least"))
        ties = ties.join(up, ["tie", "check"], "left").select("node", "check", F.coalesce("least", "tie").alias("tie"))
    return ties


def _shared(rows: DataFrame, ties: DataFrame | None = None) -> DataFrame:
    """The different rows (bucket, check, node) of buckets with two records at least, with their bucket's number of records, a sum that names
    them, and the least and the greatest. Rows are dealt by bucket once; most are alone in theirs and go no further, nor do those of a bucket
    whose records are all in one cluster by ``ties``, where every pair is compared anyway."""
    own = Window.partitionBy("bucket")
    rows = rows.repartition("bucket").distinct()
    if ties is not None:
        tie = F.coalesce("tie", "node")
        rows = rows.join(ties, ["node", "check"], "left").select("bucket", "check", "node", F.min(tie).over(own).alias("a"), F.max(tie).over(own).alias("z")).filter("a < z").drop("a", "z")
    counted = rows.select("*", F.count("*").over(own).alias("c"), F.sum(F.xxhash64("node").bitwiseAND(F.lit((1 << 40) - 1))).over(own).alias("s"), F.min("node").over(own).alias("first"), F.max("node").over(own).alias("most"))
    return counted.filter("c > 1")


def close_pairs(sets: DataFrame, runs: range, checking: int, limit: int, total: int, sampled: np.ndarray) -> DataFrame:
    """(u, v, check, kind) of these runs: links of rather close sets that meet in a small node (0), the sample's similar pairs there (1), and
    links to the first record of a large node (2)."""
    minis = sets.select("node", "mini")
    rows = first_buckets(sets, runs, FIRST_LEVELS if total > limit else 0, checking)
    small, links, ties = None, None, None
    for _ in range(1000):
        rows = stored(_shared(rows, ties), "nodes")
        # of nodes with the same records one is enough
        sums = stored(rows.groupBy("c", "s", "first", "most", "check").agg(F.min("bucket").alias("bucket")), "sums")
        rows = rows.select("bucket", "check", "node")
        part = rows.join(sums.filter(F.col("c") <= limit).select("bucket"), "bucket", "left_semi")
        small = part if small is None else small.unionByName(part)
        large = sums.filter(F.col("c") > limit).select("bucket", "first")
        if large.isEmpty():
            break
        # a large group of near copies meets the same first record in most of its nodes: each pair is compared once
        met = rows.join(large, "bucket").repartition("node").groupBy("node", "first", "check").agg(F.collect_list("bucket").alias("buckets"))
        firsts = minis.join(large.select(F.col("first").alias("node")), "node", "left_semi").select(F.col("node").alias("first"), F.col("mini").alias("first_mini"))
        # sketches are wide: after this only those of records in large nodes move, and fewer each time
        kept = stored(rows.join(large, "bucket", "left_semi").select("node").distinct(), "kept")
        sets = stored(sets.select("node", "sketch", "mini").join(kept, "node", "left_semi"), "kept_sets")
        met = met.join(sets, "node").join(firsts, "first").select("buckets", "check", "node", "first", "sketch", "mini", "first_mini")
        settled = stored(met.mapInArrow(_settle, "bucket long, check boolean, node long, first long"), "settled", 4 * TEXT_ROWS)
        part = settled.filter("bucket is null").select(F.col("first").alias("u"), F.col("node").alias("v"), "check", F.lit(2).alias("kind"))
        links = part if links is None else links.unionByName(part)
        ties = _tied(links)
        rows = settled.filter("bucket is not null").select("bucket", "check", "node")
    else:
        raise RuntimeError("nodes do not become small")
    met = small.join(minis, "node").select("bucket", "check", "node", "mini")
    out = met.repartition("bucket").sortWithinPartitions("bucket").mapInArrow(lambda batches: _brute_force(batches, sampled), "u long, v long, check boolean, kind int")
    if links is not None:
        out = out.unionByName(links)
    return stored(out.distinct(), "pairs", 4 * TEXT_ROWS)


class _Forest:
    def __init__(self):
        self.up: dict[int, int] = {}

    def root(self, x: int) -> int:
        up = self.up
        while up.setdefault(x, x) != x:
            up[x] = up[up[x]]
            x = up[x]
        return x

    def join(self, x: int, y: int) -> bool:
        x, y = self.root(x), self.root(y)
        self.up[max(x, y)] = min(x, y)
        return x != y


def candidate_clusters(sets: DataFrame, target: float = TARGET, limit: int = BRUTE) -> tuple[DataFrame, float]:
    """(node, root) of the sets that are rather close to another set, and the recall that was measured."""
    sets = sets.filter("shingles > 0")
    total = sets.count()
    sampled = np.array([r["node"] for r in sets.select("node").orderBy(F.xxhash64("node"), "node").limit(SAMPLE).collect()], np.int64)  # SAMPLE rows at most
    if total <= limit:  # every pair is compared at the root
        return components(close_pairs(sets, range(1), 0, limit, total, sampled).select("u", "v")), 1.0
    done, pairs = 0, None
    for _ in range(MOST_BATCHES):
        more = close_pairs(sets, range(done, done + (CHECK_RUNS if done else RUNS + CHECK_RUNS)), CHECK_RUNS, limit, total, sampled)
        if pairs is not None:  # what was checking before is known now
            more = more.unionByName(pairs.withColumn("check", F.lit(False)))
        done += CHECK_RUNS if done else RUNS + CHECK_RUNS
        pairs = more
        recall = _measured(pairs)
        if recall >= target:
            return components(pairs.select("u", "v")), recall
    raise RuntimeError(f"a recall of {target} was not reached in {done} runs")


def _measured(pairs: DataFrame) -> float:
    """Of the sample's similar pairs in the checking runs, the share that the other runs joined: in a small node, or by way of large ones' first records."""
    near = pairs.filter("kind = 1").select(F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v"), "check")
    found = stored(near.groupBy("u", "v").agg(F.bool_or("check").alias("checked"), F.bool_or(~F.col("check")).alias("known")).filter("checked"), "found")
    unknown, via = found.filter("not known"), 0
    if not unknown.isEmpty():
        large = pairs.filter("kind = 2 and not check")
        stars = large.select(F.col("u").alias("first"), F.col("v").alias("node")).unionByName(large.select(F.col("u").alias("first"), F.col("u").alias("node")))
        stars = stars.unionByName(_tied(large).select(F.col("tie").alias("first"), "node")).distinct()
        a, b = stars.select("first", F.col("node").alias("u")), stars.select("first", F.col("node").alias("v"))
        via = unknown.join(a, "u").join(b, ["first", "v"]).select("u", "v").distinct().count()
    sums = found.agg(F.count("*").alias("pairs"), F.count_if("known").alias("known")).first()
    return (sums["known"] + via) / sums["pairs"] if sums["pairs"] else 1.0


def exact_links(members: DataFrame) -> DataFrame:
    """(u, v, links) for rows (cluster, node, copies, shingles, set): v ties u to a linked set (or is null), links adds up over rows of u.

    Clusters are cut into blocks; a task sees two blocks (or one against itself).
    """
    weight = members.groupBy("cluster").agg(F.count("*").alias("m"), F.sum("shingles").alias("w"))
    blocks = weight.select("cluster", F.greatest(F.ceil(F.col("m") / BLOCK_RECORDS), F.ceil(F.col("w") / BLOCK_SHINGLES)).cast("int").alias("blocks"))
    placed = members.join(blocks, "cluster").withColumn("mine", F.pmod(F.xxhash64("node"), F.col("blocks")).cast("int"))
    pairs = placed.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    tasks = pairs.select("cluster", F.least("mine", "other").alias("i"), F.greatest("mine", "other").alias("j"), "mine", "node", "copies", "set")

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        at = None
        for batch in batches:
            columns = [batch.column(c).to_pylist() for c in ("cluster", "i", "j", "mine", "node", "copies", "set")]
            done = []
            for c, i, j, mine, node, copies, packed in zip(*columns):
                if (c, i, j) != at:
                    if held:
                        done.append(_compare(at, held))
                    at, held = (c, i, j), []
                held.append((mine, node, copies, packed))
            if done:
                yield _rows(done)
        if held:
            yield _rows([_compare(at, held)])

    return tasks.repartition("cluster", "i", "j").sortWithinPartitions("cluster", "i", "j", "mine").mapInArrow(run, "u long, v long, links long")


def _rows(done: list[tuple[list, list, list]]) -> pa.RecordBatch:
    u, v, n = ([x for d in done for x in d[k]] for k in range(3))
    return pa.RecordBatch.from_arrays([pa.array(u, pa.int64()), pa.array(v, pa.int64()), pa.array(n, pa.int64())], names=["u", "v", "links"])


def _compare(at: tuple, held: list[tuple]) -> tuple[list, list, list]:
    """All pairs of one block, or between two blocks, by products of incidence matrices over the shingles that occur twice."""
    _, i, j = at
    mine = np.array([h[0] for h in held])
    node = [h[1] for h in held]
    copies = np.array([h[2] for h in held], np.int64)
    sets = [np.frombuffer(h[3], np.uint64) for h in held]
    sizes = np.array([len(s) for s in sets])
    _, token, counts = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
    row = np.repeat(np.arange(len(sets)), sizes)
    shared = counts[token] > 1
    token, row = token[shared], row[shared]
    order = np.argsort(token, kind="stable")
    row = row[order]
    token = np.unique(token[order], return_inverse=True)[1]
    left, right = np.flatnonzero(mine == i), np.flatnonzero(mine == j)
    place = np.zeros(len(sets), np.int64)
    place[right] = np.arange(len(right))
    place[left] = np.arange(len(left))
    common = np.zeros((len(left), len(right)), np.float32)
    step = 2048
    for begin in range(0, int(token[-1]) + 1 if len(token) else 0, step):
        a, b = np.searchsorted(token, [begin, begin + step])
        t, r = token[a:b] - begin, row[a:b]
        one = np.zeros((len(left), step), np.float32)
        side = mine[r] == i
        one[place[r[side]], t[side]] = 1
        if i == j:
            two = one
        else:
            two = np.zeros((len(right), step), np.float32)
            two[place[r[~side]], t[~side]] = 1
        common += one @ two.T
    hit = common >= SIMILARITY * (sizes[left][:, None] + sizes[right][None, :] - common) - 1e-3
    if i == j:
        np.fill_diagonal(hit, False)
    forest = _Forest()
    u, v, n = [], [], []
    if hit.any():
        for x, y in zip(*np.nonzero(hit)) if hit.sum() < 4 * len(sets) else _spanning(hit):
            if forest.join(node[left[x]], node[right[y]]):
                u.append(node[left[x]])
                v.append(node[right[y]])
                n.append(0)
    for k, total in zip(left, hit @ copies[right]):
        u.append(node[k])
        v.append(None)
        n.append(int(total))
    if i != j:
        for k, total in zip(right, hit.T @ copies[left]):
            u.append(node[k])
            v.append(None)
            n.append(int(total))
    return u, v, n


def _spanning(hit: np.ndarray) -> Iterator[tuple[int, int]]:
    """Pairs that connect what all pairs connect: breadth first over rows and columns."""
    fresh_row, fresh_col = np.ones(hit.shape[0], bool), np.ones(hit.shape[1], bool)
    for start in range(hit.shape[0]):
        rows = [start] if fresh_row[start] else []
        fresh_row[start] = False
        while rows:
            x = rows.pop()
            for y in np.flatnonzero(hit[x] & fresh_col):
                fresh_col[y] = False
                yield x, y
                more = np.flatnonzero(hit[:, y] & fresh_row)
                fresh_row[more] = False
                for z in more:
                    yield z, y
                    rows.append(z)


def join(docs: DataFrame, key: str = "doc_id", text: str = "text", target: float = TARGET, limit: int = BRUTE) -> DataFrame:
    """key, text_hash, class_id, n_links; one row per document."""
    signed = stored(signatures(docs, key, text), "signatures", TEXT_ROWS)
    sets = signed.filter("shingles > 0").groupBy("name_a", "name_b").agg(F.min(key).alias("rep"), F.min("text_hash").alias("rep_hash"), F.count("*").alias("copies"), F.first("shingles").alias("shingles"), F.first("sketch").alias("sketch"), F.first("mini").alias("mini"))
    sets = stored(sets.select(F.xxhash64("name_a", "name_b").alias("node"), "rep", "rep_hash", "copies", "shingles", "sketch", "mini"), "sets")
    clusters, _ = candidate_clusters(sets, target, limit)
    wanted = stored(clusters.join(sets.select("node", "rep_hash", "copies", "shingles"), "node").select("node", F.col("root").alias("cluster"), "rep_hash", "copies", "shingles"), "wanted")

    def expand(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, "text"):
            hashes, begins = shingle_sets(batch.column("text"))
            a, b = set_names(hashes, begins)
            packed = pa.array([hashes[x:y].tobytes() for x, y in zip(begins[:-1], begins[1:])], pa.binary())
            yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(b), packed], names=["name_a", "name_b", "set"])

    texts = docs.select(F.xxhash64(text).alias("rep_hash"), F.col(text).alias("text")).join(wanted.select("rep_hash").distinct(), "rep_hash", "left_semi").select("text")
    expanded = texts.mapInArrow(expand, "name_a long, name_b long, set binary").select(F.xxhash64("name_a", "name_b").alias("node"), "set")
    # a representative's text may stand at several rows: one of equal sets is enough
    expanded = stored(expanded.join(wanted.select("node", "cluster", "copies", "shingles"), "node"), "expanded", TEXT_ROWS)
    if not expanded.groupBy("node").count().filter("count > 1").isEmpty():
        expanded = expanded.groupBy("node").agg(*(F.first(c).alias(c) for c in ("set", "cluster", "copies", "shingles")))
    found = stored(exact_links(expanded), "links", TEXT_ROWS)
    links = found.groupBy(F.col("u").alias("node")).agg(F.sum("links").alias("links"))
    roots = components(found.filter("v is not null"))
    classes = roots.join(sets.select("node", "rep"), "node").groupBy("root").agg(F.min("rep").alias("class_id"))
    linked = stored(roots.join(classes, "root").select("node", "class_id").join(links, "node", "left"), "linked")
    described = sets.select("node", "rep", "copies").join(linked, "node", "left").select(
        "node", F.coalesce("class_id", "rep").alias("class_id"), (F.col("copies") - 1 + F.coalesce("links", F.lit(0))).alias("n_links"))
    rows = signed.select(key, "text_hash", "shingles", F.xxhash64("name_a", "name_b").alias("node"))
    alone = rows.filter("shingles = 0").select(key, "text_hash", F.col(key).alias("class_id"), F.lit(0).cast("long").alias("n_links"))
    return rows.filter("shingles > 0").join(described, "node", "left").select(key, "text_hash", "class_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links")).unionByName(alone)


def op10_chosen_path(spark: SparkSession, sf_dir: str) -> DataFrame:
    return join(documents(spark, sf_dir)).select("doc_id", "class_id", "n_links")


def one_of_each(docs: DataFrame) -> DataFrame:
    """``docs`` with only the least doc_id of each class; rows without id or words stay, repeated rows leave one."""
    found = join(docs)
    name = fresh("text_hash", docs)
    gone = found.filter("class_id is not null and doc_id <> class_id").select("doc_id", F.col("text_hash").alias(name)).distinct()
    kept = docs.withColumn(name, F.xxhash64("text")).join(gone, ["doc_id", name], "left_anti")
    again = stored(docs.groupBy("doc_id", F.xxhash64("text").alias(name)).agg(F.count("*").alias("_times")).filter("_times > 1 and doc_id is not null").select("doc_id", name), "again")
    if not again.isEmpty():
        repeated = kept.join(again, ["doc_id", name], "left_semi").dropDuplicates(["doc_id", name])
        kept = kept.join(again, ["doc_id", name], "left_anti").unionByName(repeated)
    return kept.select(*(F.col(f"`{c}`") for c in docs.columns))


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Second pipeline stage: one document of each group of near copies stays."""
    return one_of_each(docs)
