"""Second physical strategy: the network goes to every task as sorted arrays, and each query is one label-setting search there.

Only for networks of a checked size (``BROADCAST_ARCS``); queries are spread over tasks, nothing is shuffled. The searches follow the
published order of work: labels leave a heap by their predicted label, outside-first.
"""

from __future__ import annotations

import heapq
import time
from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from zoneroute.plans.choose import KERNEL_ARCS

BROADCAST_ARCS = KERNEL_ARCS
_INF = 1 << 62


@dataclass
class Network:
    """Adjacency of nodes 0..n-1 as plain lists; ids maps back."""

    ids: np.ndarray
    out: list[list[tuple[int, int, int]]]
    into: list[list[tuple[int, int, int]]]

    @classmethod
    def collect(cls, arcs: DataFrame) -> Network:
        rows = arcs.select("u", "v", "w", "x").limit(BROADCAST_ARCS + 1).toArrow()
        if rows.num_rows > BROADCAST_ARCS:
            raise RuntimeError("the network is larger than the bound for broadcasts; use the bulk searches")
        return cls.of(*(rows.column(c).to_numpy() for c in ("u", "v", "w", "x")))

    @classmethod
    def of(cls, u: np.ndarray, v: np.ndarray, w: np.ndarray, x: np.ndarray) -> Network:
        ids = np.unique(np.concatenate([u, v]))
        out: list[list[tuple[int, int, int]]] = [[] for _ in ids]
        into: list[list[tuple[int, int, int]]] = [[] for _ in ids]
        for a, b, c, d in zip(np.searchsorted(ids, u).tolist(), np.searchsorted(ids, v).tolist(), w.tolist(), x.tolist()):
            out[a].append((b, c, d))
            into[b].append((a, c, d))
        return cls(ids, out, into)

    def place(self, node: int) -> int | None:
        at = int(np.searchsorted(self.ids, node))
        return at if at < len(self.ids) and self.ids[at] == node else None


def sweep(adjacency: list[list[tuple[int, int, int]]], source: int, outside_first: bool, goal: int = -1, stretch: int = 0, cap: int = _INF, inside: dict[int, int] | None = None) -> dict[int, int]:
    """Best packed labels (first << 31 | second) by settled node. Stops once the first cost exceeds ``cap``, or, when ``goal`` is settled,
    its first cost stretched by ``stretch`` per mille. ``inside``: only these nodes are entered."""
    best = {source: 0}
    done: dict[int, int] = {}
    heap = [(0, source)]
    while heap:
        cost, n = heapq.heappop(heap)
        if n in done:
            continue
        if cost >> 31 > cap:
            break
        done[n] = cost
        if n == goal:
            cap = min(cap, (cost >> 31) * (1000 + stretch) // 1000)
        for m, w, x in adjacency[n]:
            if m not in done and (inside is None or m in inside):
                c = cost + ((x << 31) + w if outside_first else (w << 31) + x)
                if c < best.get(m, _INF):
                    best[m] = c
                    heapq.heappush(heap, (c, m))
    return done


MASK = (1 << 31) - 1


def bounded_detour(net: Network, s: int, t: int, eps_pm: int, settle: bool = False) -> tuple[int, int, int, int, list[int]] | None:
    """(t, x, dist, labels, path) of the bound-tightening search, or None if t can't be reached from s.

    The reverse sweeps stay inside what the limit and the first bound allow: other nodes can't lie on an answer.
    """
    tf = sweep(net.into, t, False, s, eps_pm)
    if s not in tf:
        return None
    dist, bound = tf[s] >> 31, tf[s] & MASK
    limit = dist * (1000 + eps_pm) // 1000
    of = sweep(net.into, t, True, cap=bound, inside=tf)
    parents: dict[tuple[int, int, int], tuple[int, int, int] | None] = {(s, 0, 0): None}
    fronts: dict[int, list[tuple[int, int]]] = {s: [(0, 0)]}
    first = of[s] if s in of else tf[s]
    heap = [(first >> 31, dist, s, 0, 0)]
    closed: set[int] = set()
    made = 1
    while heap:
        px, pt, n, lt, lx = heapq.heappop(heap)
        if px > bound or (lt, lx) not in fronts[n]:
            continue
        if n == t:
            path, at = [], (n, lt, lx)
            while at is not None:
                path.append(at[0])
                at = parents[at]
            return lt, lx, dist, made, path[::-1]
        if lt + (of[n] & MASK) <= limit:
            closed.add(n)
        for m, w, x in net.out[n]:
            if m in closed:
                continue
            time_first, outside_first = tf.get(m), of.get(m)
            if time_first is None or outside_first is None:
                continue
            t2, x2 = lt + w, lx + x
            if t2 + (time_first >> 31) > limit or x2 + (outside_first >> 31) > bound:
                continue
            front = fronts.setdefault(m, [])
            if any(a <= t2 and b <= x2 for a, b in front):
                continue
            front[:] = [(a, b) for a, b in front if not (t2 <= a and x2 <= b)]
            front.append((t2, x2))
            parents[(m, t2, x2)] = (n, lt, lx)
            made += 1
            heapq.heappush(heap, (x2 + (outside_first >> 31), t2 + (time_first >> 31), m, t2, x2))
            if t2 + (outside_first & MASK) <= limit:
                bound = min(bound, x2 + (outside_first >> 31))
            else:
                bound = min(bound, x2 + (time_first & MASK))
    return None


def skyline_routes(net: Network, s: int, t: int, max_labels: int = 5_000_000) -> tuple[list[tuple[int, int]], int] | None:
    """All non-dominated (t, x) of s-t routes, and the number of labels made; best-first by total time."""
    tf = sweep(net.into, t, False)
    if s not in tf:
        return None
    of = sweep(net.into, t, True)
    fronts: dict[int, list[tuple[int, int]]] = {s: [(0, 0)]}
    heap = [(tf[s] >> 31, of[s] >> 31, s, 0, 0)]
    found: list[tuple[int, int]] = []
    made = 1
    while heap:
        pt, px, n, lt, lx = heapq.heappop(heap)
        if any(a <= pt and b <= px and (a < pt or b < px) for a, b in found) or (lt, lx) not in fronts[n]:
            continue
        if n == t:
            if (lt, lx) not in found:
                found.append((lt, lx))
            continue
        for m, w, x in net.out[n]:
            if m not in tf:
                continue
            t2, x2 = lt + w, lx + x
            bt, bx = t2 + (tf[m] >> 31), x2 + (of[m] >> 31)
            if any(a <= bt and b <= bx for a, b in found):
                continue
            front = fronts.setdefault(m, [])
            if any(a <= t2 and b <= x2 for a, b in front):
                continue
            front[:] = [(a, b) for a, b in front if not (t2 <= a and x2 <= b)]
            front.append((t2, x2))
            made += 1
            if made > max_labels:
                raise RuntimeError("too many labels")
            heapq.heappush(heap, (bt, bx, m, t2, x2))
    return sorted(found), made


def least_outside(net: Network, s: int, t: int) -> tuple[int, int] | None:
    """(x, nodes settled): one search on outside weights, stopped at t."""
    best, done, heap = {s: 0}, set(), [(0, s)]
    while heap:
        cost, n = heapq.heappop(heap)
        if n in done:
            continue
        done.add(n)
        if n == t:
            return cost, len(done)
        for m, _, x in net.out[n]:
            if m not in done and cost + x < best.get(m, _INF):
                best[m] = cost + x
                heapq.heappush(heap, (cost + x, m))
    return None


def run_queries(net: Network, queries: DataFrame, method: str, tasks: int | None = None) -> DataFrame:
    """(qid, found, t, x, dist, labels, path, seconds) of each query (qid, s, t, eps_pm). Methods: btls, pls, lop."""
    spark = queries.sparkSession
    handed = spark.sparkContext.broadcast(net)

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        network = handed.value
        for batch in batches:
            rows = []
            for qid, s, t, eps in zip(*(batch.column(c).to_pylist() for c in ("qid", "s", "t", "eps_pm"))):
                begin = time.perf_counter()
                rows.append((qid, *_answer(network, method, s, t, eps), time.perf_counter() - begin))
            names = ["qid", "found", "t", "x", "dist", "labels", "path", "seconds"]
            kinds = [pa.int64(), pa.bool_(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.list_(pa.int64()), pa.float64()]
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], k) for i, k in enumerate(kinds)], names=names)

    spread = queries.select("qid", "s", "t", F.col("eps_pm").cast("long")).repartition(tasks or spark.sparkContext.defaultParallelism, "qid")
    return spread.mapInArrow(run, "qid long, found boolean, t long, x long, dist long, labels long, path array<long>, seconds double")


def _answer(net: Network, method: str, s: int, t: int, eps: int) -> tuple:
    missing = (False, None, None, None, 0, None)
    a, b = net.place(s), net.place(t)
    if s == t:
        return True, 0, 0, 0, 0, [s]
    if a is None or b is None:
        return missing
    if method == "lop":
        got = least_outside(net, a, b)
        return missing if got is None else (True, None, got[0], None, got[1], None)
    if method == "btls":
        got = bounded_detour(net, a, b, eps)
        return missing if got is None else (True, got[0], got[1], got[2], got[3], net.ids[got[4]].tolist())
    routes = skyline_routes(net, a, b)
    if routes is None:
        return missing
    front, made = routes
    dist = front[0][0]
    t_best, x_best = min(((p, q) for p, q in front if p * 1000 <= (1000 + eps) * dist), key=lambda p: (p[1], p[0]))
    return True, t_best, x_best, dist, made, None
