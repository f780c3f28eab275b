"""Searches inside tasks: a network within the checked bound goes to every task as sorted arrays, and each group of seeds is one search there.

Nothing is shuffled but seeds and results, and no round is written, so a search costs what it reaches, whatever the hops. Networks beyond
``storage.LOCAL_ARCS`` are searched by rounds over DataFrames (``shortest``, ``bounds``, ``overlay``); both give the same costs.
"""

from __future__ import annotations

import heapq
from collections.abc import Callable, Iterable, Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from zoneroute import storage
from zoneroute.types import LABEL_BITS, LABEL_MASK

_FAR = np.int64(1 << 62)
_MANY = (1 << 31) - 1
_ROWS = 1 << 16


class Spans:
    """Rows (equally long arrays) that wait for their span of costs."""

    def __init__(self, width: int):
        self.width = width
        self.waiting: dict[int, list[tuple[np.ndarray, ...]]] = {}
        self.order: list[int] = []

    def put(self, when: np.ndarray, *rows: np.ndarray) -> None:
        span = when // self.width
        by = np.argsort(span, kind="stable")
        span, rows = span[by], tuple(r[by] for r in rows)
        edge = np.flatnonzero(np.diff(span, prepend=-1))
        for k, begin in enumerate(edge.tolist()):
            end = int(edge[k + 1]) if k + 1 < len(edge) else len(span)
            key = int(span[begin])
            if key not in self.waiting:
                self.waiting[key] = []
                heapq.heappush(self.order, key)
            self.waiting[key].append(tuple(r[begin:end] for r in rows))

    def take(self) -> tuple[int, list[np.ndarray]]:
        key = heapq.heappop(self.order)
        parts = self.waiting.pop(key)
        return key, [np.concatenate(c) for c in zip(*parts)]

    def __bool__(self) -> bool:
        return bool(self.order)


@dataclass
class Roads:
    """Arcs ordered by their tail: those of place i are starts[i] to starts[i + 1]; ``ids`` maps places back to nodes."""

    ids: np.ndarray
    starts: np.ndarray
    heads: np.ndarray
    costs: list[np.ndarray]
    zones: np.ndarray | None = None
    rims: np.ndarray | None = None
    _best: np.ndarray | None = field(default=None, repr=False)
    _lists: tuple | None = field(default=None, repr=False)
    _back: Roads | None = field(default=None, repr=False)

    @classmethod
    def collect(cls, arcs: DataFrame, *costs: str, zones: DataFrame | None = None) -> Roads | None:
        """Of arcs (u, v, costs), or None if they are more than the bound. ``zones``: (node, zone_id, role)."""
        rows = arcs.select("u", "v", *costs).limit(storage.LOCAL_ARCS + 1).toArrow()
        if rows.num_rows > storage.LOCAL_ARCS:
            return None
        u, v, *weights = (rows.column(i).to_numpy() for i in range(rows.num_columns))
        ids = np.unique(np.concatenate([u, v]))
        tail, head = np.searchsorted(ids, u), np.searchsorted(ids, v).astype(np.int32)
        by = np.argsort(tail, kind="stable")
        out = cls(ids, np.searchsorted(tail[by], np.arange(len(ids) + 1)), head[by], [w[by].astype(np.int64) for w in weights])
        if zones is not None:
            own = zones.select("node", "zone_id", (F.col("role") == "rim").alias("rim")).toArrow()
            at, known = out.places(own.column("node").to_numpy())
            out.zones, out.rims = np.full(len(ids), -1, np.int64), np.zeros(len(ids), bool)
            out.zones[at] = own.column("zone_id").to_numpy()[known]
            out.rims[at] = own.column("rim").to_numpy()[known]
        return out

    def places(self, nodes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Places of the nodes that have arcs, and which nodes these are."""
        if not len(self.ids):
            return np.zeros(0, np.int64), np.zeros(len(nodes), bool)
        at = np.minimum(np.searchsorted(self.ids, nodes), len(self.ids) - 1)
        known = self.ids[at] == nodes
        return at[known], known

    def leaving(self, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The arcs that leave each of these places, and for each arc the position of its place in ``at``."""
        begin = self.starts[at]
        count = self.starts[at + 1] - begin
        arc = np.repeat(begin - np.cumsum(count) + count, count) + np.arange(count.sum())
        return arc, np.repeat(np.arange(len(at)), count)

    def search(self, seeds: np.ndarray, start: np.ndarray, cost: int = 0, cap: int | None = None, packed: bool = False, goal: int = -1, inside: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Places reached, their least costs, and the place before each (-1 for a seed).

        Spans of costs no longer than the least weight above zero are worked off in order, each by waves of improved places, so that hardly
        a place is expanded twice.

        ``cap`` cuts off (packed: by the first cost), ``goal`` drops what does not beat its cost, only places ``inside`` are entered.
        """
        if self._best is None:
            self._best, self._before = np.full(len(self.ids), _FAR), np.full(len(self.ids), -1, np.int32)
        best, before, weight = self._best, self._before, self.costs[cost]
        np.minimum.at(best, seeds, start)
        steps = weight >> LABEL_BITS if packed else weight
        least = max(1, int(steps[steps > 0].min(initial=LABEL_MASK)))
        spans = Spans(least << LABEL_BITS if packed else least)
        seen = [np.unique(seeds)]
        spans.put(best[seen[0]], seen[0])
        span, front = -1, seen[0][:0]
        try:
            while spans or len(front):
                if not len(front):
                    span, (front,) = spans.take()
                    if goal >= 0 and span * spans.width > best[goal]:
                        break
                    front = np.unique(front)
                    front = front[best[front] // spans.width == span]
                    continue
                arc, at = self.leaving(front)
                to, old, more = self.heads[arc], best[front][at], weight[arc]
                if packed and len(arc) and ((old & LABEL_MASK) + (more & LABEL_MASK)).max() > LABEL_MASK:
                    raise RuntimeError(f"a path's cost exceeds {LABEL_MASK}: scale the weights down")
                new = old + more
                better = new < best[to]
                if cap is not None:
                    better &= (new >> LABEL_BITS if packed else new) <= cap
                if goal >= 0:
                    better &= new < best[goal]
                if inside is not None:
                    better &= inside[to]
                to, new, tail = to[better], new[better], front[at[better]]
                np.minimum.at(best, to, new)
                won = best[to] == new
                before[to[won]] = tail[won]
                to = np.unique(to[won])
                seen.append(to)
                when = best[to]
                now = when // spans.width == span
                spans.put(when[~now], to[~now])
                front = to[now]
            reached = np.unique(np.concatenate(seen))
            return reached, best[reached], before[reached]
        finally:
            for part in seen:
                best[part], before[part] = _FAR, -1

    def meet_zones(self, seeds: list[int], own: int, goals: Iterable[int] = (), every: bool = False) -> tuple[dict[int, int], dict[int, int]]:
        """Least cost of each zone of which a shortest way meets no other zone but ``own`` (-1: none), and the cost of each goal.

        Labels leave a heap by cost, then by zones met; it ends once none that came over free ground is left (and all goals are
        settled). ``every``: other zones on the way don't matter.
        """
        if self._lists is None:
            self._lists = (self.starts.tolist(), self.heads.tolist(), self.costs[0].tolist(), self.zones.tolist(), self.rims.tolist())
        starts, heads, weights, zones, rims = self._lists
        best: dict[int, tuple[int, int, int]] = {s: (0, 0, 0) for s in seeds}
        heap = [(0, 0, 0, s) for s in seeds]
        heapq.heapify(heap)
        free, done, wanted = len(heap), set(), set(goals)
        found: dict[int, int] = {}
        costs: dict[int, int] = {}
        while heap and (free or wanted or every):
            cost, via, strange, n = heapq.heappop(heap)
            if n in done:
                continue
            done.add(n)
            free -= not strange
            if n in wanted:
                wanted.discard(n)
                costs[n] = cost
            zone = zones[n]
            if rims[n] and zone != own and (every or via == zone + 1) and zone not in found:
                found[zone] = cost
            for k in range(starts[n], starts[n + 1]):
                m = heads[k]
                if m in done:
                    continue
                z = zones[m]
                label = (cost + weights[k], via if z < 0 or z == own else z + 1 if via in (0, z + 1) else _MANY, int(via != 0))
                old = best.get(m)
                if old is None or label < old:
                    free += (not label[2]) - (old is not None and not old[2])
                    best[m] = label
                    heapq.heappush(heap, (*label, m))
        return found, costs


    def meet_hubs(self, seeds: list[int]) -> dict[int, int]:
        """Hubs above a zone (arcs rise; costs[1] tells arcs that lead over a zone) and their costs, as far as no other zone comes between.

        A way over a third zone counts as strange: it is followed, as it may show that a hub is nearer that way, but gives no label.
        """
        if self._lists is None:
            self._lists = (self.starts.tolist(), self.heads.tolist(), self.costs[0].tolist(), self.zones.tolist(), self.costs[1].tolist())
        starts, heads, weights, zones, over = self._lists
        best = {s: (0, 1) for s in seeds}
        heap = [(0, 1, s) for s in best]
        heapq.heapify(heap)
        rims, free, done = set(best), len(heap), set()
        found: dict[int, int] = {}
        while free:
            cost, own, n = heapq.heappop(heap)
            if n in done:
                continue
            done.add(n)
            free -= own
            if own:
                found[n] = cost
                own = int(zones[n] < 0 or n in rims)
            for k in range(starts[n], starts[n + 1]):
                m = heads[k]
                if m in done:
                    continue
                label = (cost + weights[k], own and not over[k])
                old = best.get(m)
                if old is None or label < old:
                    free += label[1] - (old is not None and old[1])
                    best[m] = label
                    heapq.heappush(heap, (*label, m))
        return found


def _spread(groups: DataFrame) -> DataFrame:
    """Groups dealt evenly to tasks."""
    return groups.repartition(2 * groups.sparkSession.sparkContext.defaultParallelism)


def _in_tasks(roads: Roads, groups: DataFrame, one: Callable, schema: str) -> DataFrame:
    """``one(roads, row)`` gives the columns of each group's rows; written once, as a search is dear."""
    handed = groups.sparkSession.sparkContext.broadcast(roads)
    names = [c.split()[0] for c in schema.split(", ")]
    kinds = {"long": pa.int64(), "array<long>": pa.list_(pa.int64())}
    types = [kinds[c.split()[1]] for c in schema.split(", ")]

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        network = handed.value
        for batch in batches:
            for row in batch.to_pylist():
                columns = [c if isinstance(c, pa.Array) else pa.array(c, t) for c, t in zip(one(network, row), types)]
                for k in range(0, len(columns[0]), _ROWS):
                    yield pa.RecordBatch.from_arrays([c.slice(k, _ROWS) for c in columns], names=names)

    return storage.cut(_spread(groups).mapInArrow(run, schema))


def multi_source(roads: Roads, seeds: DataFrame, radius: int | None = None, packed: bool = False) -> DataFrame:
    """(src, node, cost, pred), as ``shortest.multi_source``."""
    groups = seeds.groupBy("src").agg(F.collect_list(F.struct("node", "cost")).alias("s"))

    def one(net: Roads, row: dict) -> tuple:
        node, cost = (np.array([s[c] for s in row["s"]], np.int64) for c in ("node", "cost"))
        at, known = net.places(node)
        reached, costs, before = net.search(at, cost[known], cap=radius, packed=packed)
        alone = sorted({n: c for n, c in sorted(zip(node[~known].tolist(), cost[~known].tolist()), reverse=True)}.items())
        nodes = np.concatenate([net.ids[reached], np.array([n for n, _ in alone], np.int64)])
        costs = np.concatenate([costs, np.array([c for _, c in alone], np.int64)])
        back = np.concatenate([before, np.full(len(alone), -1)])
        pred = pa.array(net.ids[np.maximum(back, 0)] if len(net.ids) else back, mask=back < 0)
        return np.full(len(nodes), row["src"]), nodes, costs, pred

    return _in_tasks(roads, groups, one, "src long, node long, cost long, pred long")


def p2p(roads: Roads, queries: DataFrame, packed: bool = False) -> DataFrame:
    """(qid, cost) of queries (qid, s, t), as ``shortest.p2p``."""

    def one(net: Roads, row: dict) -> tuple:
        if row["s"] == row["t"]:
            return [row["qid"]], [0]
        ends, known = net.places(np.array([row["s"], row["t"]]))
        if not known.all():
            return [], []
        reached, costs, _ = net.search(ends[:1], np.zeros(1, np.int64), packed=packed, goal=int(ends[1]))
        hit = reached == ends[1]
        return np.full(int(hit.sum()), row["qid"]), costs[hit]

    return _in_tasks(roads, queries.select("qid", "s", "t"), one, "qid long, cost long")


def extremes(roads: Roads, queries: DataFrame) -> DataFrame:
    """(qid, tf, of) of connected queries (qid, s, t): the least of each of the two packed costs; each is a search of its own that ends at t."""

    def one(net: Roads, row: dict) -> tuple:
        if row["s"] == row["t"]:
            return [row["qid"]], [row["k"]], [0]
        ends, known = net.places(np.array([row["s"], row["t"]]))
        if not known.all():
            return [], [], []
        reached, costs, _ = net.search(ends[:1], np.zeros(1, np.int64), row["k"], packed=True, goal=int(ends[1]))
        hit = reached == ends[1]
        return np.full(int(hit.sum()), row["qid"]), np.full(int(hit.sum()), row["k"]), costs[hit]

    twice = queries.select("qid", "s", "t", F.explode(F.array(F.lit(1), F.lit(0))).alias("k"))
    found = _in_tasks(roads, twice, one, "qid long, k long, cost long")
    return found.groupBy("qid").agg(F.min(F.when(F.col("k") == 0, F.col("cost"))).alias("tf"), F.min(F.when(F.col("k") == 1, F.col("cost"))).alias("of"))


def routes(roads: Roads, pairs: DataFrame) -> DataFrame:
    """(src, goal, path): a shortest route of each pair (src, goal) that is connected."""
    groups = pairs.groupBy("src").agg(F.collect_set("goal").alias("goals"))

    def one(net: Roads, row: dict) -> tuple:
        src, goals, paths = row["src"], [], []
        at, known = net.places(np.array([src]))
        reached, _, before = net.search(at, np.zeros(len(at), np.int64))
        for goal in row["goals"]:
            end, _ = net.places(np.array([goal]))
            k = int(np.searchsorted(reached, end[0])) if len(end) else len(reached)
            if goal != src and (k == len(reached) or reached[k] != end[0]):
                continue
            path = [goal]
            while path[-1] != src:
                p = int(before[k])
                path.append(int(net.ids[p]))
                k = int(np.searchsorted(reached, p))
            goals.append(goal)
            paths.append(path[::-1])
        return [src] * len(goals), goals, paths

    return _in_tasks(roads, groups, one, "src long, goal long, path array<long>")


def completions(roads: Roads, targets: DataFrame) -> DataFrame:
    """(tgt, node, tf, of) over reversed arcs whose two packed costs are time-first and outside-first; targets (tgt, cap), cap may be null."""

    def one(net: Roads, row: dict) -> tuple:
        at, known = net.places(np.array([row["tgt"]]))
        if not len(at):
            return [row["tgt"]], [row["tgt"]], [0], [0]
        zero = np.zeros(1, np.int64)
        reached, tf, _ = net.search(at, zero, 0, row["cap"], True)
        inside = None
        if row["cap"] is not None:
            inside = np.zeros(len(net.ids), bool)
            inside[reached] = True
        _, of, _ = net.search(at, zero, 1, None, True, inside=inside)
        return np.full(len(reached), row["tgt"]), net.ids[reached], tf, of

    return _in_tasks(roads, targets, one, "tgt long, node long, tf long, of long")


def zone_edges(roads: Roads, seeds: DataFrame, every: bool = False) -> DataFrame:
    """(src, zv, w) for seeds (src, node, zone), as ``Roads.meet_zones`` finds them from each group."""
    groups = seeds.groupBy("src").agg(F.collect_list("node").alias("nodes"), F.min("zone").alias("zone"))

    def one(net: Roads, row: dict) -> tuple:
        at, _ = net.places(np.array(row["nodes"], np.int64))
        found, _ = net.meet_zones(at.tolist(), -1 if row["zone"] is None else row["zone"], every=every)
        return [row["src"]] * len(found), list(found), list(found.values())

    return _in_tasks(roads, groups, one, "src long, zv long, w long")


def attachments(roads: Roads, sources: DataFrame) -> DataFrame:
    """(src, zv, goal, w) for sources (src, zone, goals): edges to zones (goal null) and costs to goals (zv null)."""

    def one(net: Roads, row: dict) -> tuple:
        at, _ = net.places(np.array([row["src"]]))
        goals, known = net.places(np.array(row["goals"] or [], np.int64))
        found, costs = net.meet_zones(at.tolist(), -1 if row["zone"] is None else row["zone"], goals.tolist())
        zv = [*found, *[None] * len(costs)]
        goal = [*[None] * len(found), *(int(net.ids[g]) for g in costs)]
        return [row["src"]] * len(zv), zv, goal, [*found.values(), *costs.values()]

    return _in_tasks(roads, sources, one, "src long, zv long, goal long, w long")


def components(edges: DataFrame) -> DataFrame:
    """(node, zone_id), as ``zones.components``; one task holds all edges."""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts = [(b.column("u").to_numpy(), b.column("v").to_numpy()) for b in batches if b.num_rows]
        if not parts:
            return
        u, v = (np.concatenate(c) for c in zip(*parts))
        ids, at = np.unique(np.concatenate([u, v]), return_inverse=True)
        a, b = at[: len(u)], at[len(u) :]
        root = np.arange(len(ids))
        while len(a):
            high, low = np.maximum(root[a], root[b]), np.minimum(root[a], root[b])
            apart = high != low
            a, b = a[apart], b[apart]
            np.minimum.at(root, high[apart], low[apart])
            while (root[root] != root).any():
                root = root[root]
        for k in range(0, len(ids), _ROWS):
            yield pa.RecordBatch.from_arrays([pa.array(ids[k : k + _ROWS]), pa.array(ids[root[k : k + _ROWS]])], names=["node", "zone_id"])

    return storage.cut(edges.select("u", "v").filter("u is not null and v is not null").coalesce(1).mapInArrow(run, "node long, zone_id long"))


def _least(u: np.ndarray, v: np.ndarray, w: np.ndarray, mid: np.ndarray, nodes: int) -> tuple[np.ndarray, ...]:
    """One arc of least weight for each pair (u, v), in their order."""
    by = np.lexsort((w, u * nodes + v))
    u, v, w, mid = u[by], v[by], w[by], mid[by]
    first = np.ones(len(u), bool)
    first[1:] = (u[1:] != u[:-1]) | (v[1:] != v[:-1])
    return u[first], v[first], w[first], mid[first]


def _fan(starts: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    begin = starts[at]
    count = starts[at + 1] - begin
    return np.repeat(begin - np.cumsum(count) + count, count) + np.arange(count.sum()), np.repeat(np.arange(len(at)), count)


def contracted(u: np.ndarray, v: np.ndarray, w: np.ndarray, nodes: int, core: int, max_degree: int, max_rounds: int) -> tuple[np.ndarray, tuple[np.ndarray, ...], int]:
    """Level of each place, all arcs (u, v, w, mid; -1 for none), and the number of rounds, as ``hierarchy.build_hierarchy`` makes them."""
    left = _least(u, v, w, np.full(len(u), -1), nodes)
    every = [left]
    level, rounds = np.zeros(nodes, np.int64), 0
    order = np.argsort(np.argsort((np.arange(nodes, dtype=np.uint64) + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15)))
    for rounds in range(1, max_rounds + 1):
        u, v, w, mid = left
        starts = np.searchsorted(u, np.arange(nodes + 1))
        degree = np.diff(starts)
        if np.count_nonzero(degree) <= core:
            break
        rank = np.where((degree > 0) & (degree <= max_degree), degree * nodes + order, _FAR)
        near = np.full(nodes, _FAR)
        np.minimum.at(near, u, rank[v])
        np.minimum.at(near, v, rank[u])
        chosen = rank < near
        if not chosen.any():
            break
        level[chosen] = rounds
        into = np.flatnonzero(chosen[v])
        arc, at = _fan(starts, v[into])
        a, b, c, via = u[into][at], v[arc], w[into][at] + w[arc], u[arc]
        a, b, c, via = _least(*(x[a != b] for x in (a, b, c, via)), nodes)
        stay = ~(chosen[u] | chosen[v])
        u, v, w, mid = (x[stay] for x in left)
        starts, names = np.searchsorted(u, np.arange(nodes + 1)), u * nodes + v
        needed = np.ones(len(a), bool)
        for k in range(0, len(a), _ROWS):  # a way over one other node may be as short
            arc, at = _fan(starts, a[k : k + _ROWS])
            name = v[arc] * nodes + b[k : k + _ROWS][at]
            place = np.minimum(np.searchsorted(names, name), max(len(names) - 1, 0))
            hit = np.flatnonzero(names[place] == name) if len(names) else np.zeros(0, np.int64)
            seen = w[arc[hit]] + w[place[hit]] <= c[k : k + _ROWS][at[hit]]
            needed[k + at[hit[seen]]] = False
        more = tuple(x[needed] for x in (a, b, c, via))
        every.append(more)
        left = _least(*(np.concatenate(x) for x in zip((u, v, w, mid), more)), nodes)
    level[level == 0] = rounds + 1
    level[left[0]] = level[left[1]] = TOP
    return level, _least(*(np.concatenate(x) for x in zip(*every)), nodes), rounds


#: The level of a hierarchy's core.
TOP = 1_000_000


def hierarchy(arcs: DataFrame, core: int, max_degree: int, max_rounds: int) -> DataFrame:
    """Rows (kind, u, v, w, mid) of a hierarchy that one task builds: arcs (kind 0), levels w of nodes u (kind 1), the number w of rounds (kind 2)."""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts = [tuple(b.column(c).to_numpy() for c in ("u", "v", "w")) for b in batches if b.num_rows]
        u, v, w = (np.concatenate(c) for c in zip(*parts)) if parts else (np.zeros(0, np.int64),) * 3
        ids, at = np.unique(np.concatenate([u, v]), return_inverse=True)
        level, (a, b, c, mid), rounds = contracted(at[: len(u)], at[len(u) :], w, len(ids), core, max_degree, max_rounds)
        middle = pa.array(ids[mid] if len(ids) else mid, mask=mid < 0)
        for kind, columns in enumerate(((ids[a] if len(ids) else a, ids[b] if len(ids) else b, c, middle), (ids, ids, level, pa.nulls(len(ids), pa.int64())), (*(np.array([0]),) * 2, np.array([rounds]), pa.nulls(1, pa.int64())))):
            columns = [pa.array(np.full(len(columns[0]), kind, np.int32)), *(x if isinstance(x, pa.Array) else pa.array(x) for x in columns)]
            for k in range(0, len(columns[0]), _ROWS):
                yield pa.RecordBatch.from_arrays([x.slice(k, _ROWS) for x in columns], names=["kind", "u", "v", "w", "mid"])

    return storage.cut(arcs.select("u", "v", "w").coalesce(1).mapInArrow(run, "kind int, u long, v long, w long, mid long"))


def over_zones(u: np.ndarray, v: np.ndarray, mid: np.ndarray, level: np.ndarray, zoned: np.ndarray) -> np.ndarray:
    """Which arcs (ordered by u, v) of a hierarchy stand for a way that has a zone's node inside."""
    over = np.zeros(len(u), bool)
    names = u * len(level) + v
    made = np.where(mid < 0, 0, level[mid])
    by = np.argsort(made, kind="stable")
    edge = np.flatnonzero(np.diff(made[by], prepend=-1))
    for begin, end in zip(edge, np.append(edge[1:], len(by))):
        at = by[begin:end]
        if made[at[0]]:
            m = mid[at]
            over[at] = zoned[m] | over[np.searchsorted(names, u[at] * len(level) + m)] | over[np.searchsorted(names, m * len(level) + v[at])]
    return over


def zone_labels(levels: DataFrame, arcs: DataFrame, zones: DataFrame) -> DataFrame | None:
    """(zone_id, hub, dist) of a hierarchy (levels, arcs), without labels of ways over a third zone; None if more arcs rise than the bound.

    One task marks the arcs that lead over zones; the rising ones go to every task.
    """
    nodes = levels.join(zones.select("node", "zone_id"), "node", "left").select(F.lit(1).alias("kind"), F.col("node").alias("u"), F.col("level").cast("long").alias("v"), F.coalesce("zone_id", F.lit(-1)).cast("long").alias("w"), F.lit(-1).cast("long").alias("mid"))
    both = storage.cut(arcs.select(F.lit(0).alias("kind"), "u", "v", "w", F.coalesce("mid", F.lit(-1)).alias("mid")).unionByName(nodes))

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts = [tuple(b.column(c).to_numpy() for c in ("kind", "u", "v", "w", "mid")) for b in batches if b.num_rows]
        if not parts:
            return
        kind, *rows = (np.concatenate(c) for c in zip(*parts))
        ids, level, zone, _ = (c[kind == 1] for c in rows)
        u, v, w, mid = (c[kind == 0] for c in rows)
        by = np.argsort(ids)
        ids, level, zone = ids[by], level[by], zone[by]
        u, v, mid = np.searchsorted(ids, u), np.searchsorted(ids, v), np.where(mid < 0, -1, np.searchsorted(ids, mid))
        by = np.lexsort((v, u))
        u, v, w, mid = u[by], v[by], w[by], mid[by]
        up = (level[u] < level[v]) | ((level[u] == TOP) & (level[v] == TOP))
        out = [c[up] for c in (ids[u], ids[v], w, over_zones(u, v, mid, level, zone >= 0).astype(np.int64))]
        for k in range(0, len(out[0]), _ROWS):
            yield pa.RecordBatch.from_arrays([pa.array(c[k : k + _ROWS]) for c in out], names=["u", "v", "w", "over"])

    rising = storage.cut(both.coalesce(1).mapInArrow(run, "u long, v long, w long, over long"))
    roads = Roads.collect(rising, "w", "over", zones=zones)
    if roads is None:
        return None
    groups = zones.filter("role = 'rim'").groupBy("zone_id").agg(F.collect_list("node").alias("nodes"))

    def one(net: Roads, row: dict) -> tuple:
        at, known = net.places(np.array(row["nodes"], np.int64))
        found = net.meet_hubs(at.tolist())
        hubs = {n: 0 for n, k in zip(row["nodes"], known) if not k} | {int(net.ids[n]): c for n, c in found.items()}
        return [row["zone_id"]] * len(hubs), list(hubs), list(hubs.values())

    return _in_tasks(roads, groups, one, "zone_id long, hub long, dist long")
