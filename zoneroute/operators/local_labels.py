"""Label searches inside tasks: each query of a batch is one search over the whole network, in order of time, on arrays.

A search works off one span of time after another. A span is no longer than the least weight of an arc, so no label of a span leads
into it again, and a label stays at its node exactly if its outside time is less than that of every label that came there before: one
number a node decides dominance. Both completions of a label are real routes, so they bound what is still worth a label.
Networks beyond ``storage.LOCAL_ARCS`` are searched by rounds (``detour``), with the same answers.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from zoneroute import storage
from zoneroute.operators.local import Roads, Spans, _spread
from zoneroute.types import LABEL_BITS, LABEL_MASK

_FAR = np.int64(1 << 61)
_ROWS = 1 << 16


def backwards(roads: Roads) -> Roads:
    """The network with its arcs turned round, made once."""
    if roads._back is not None:
        return roads._back
    tails = np.repeat(np.arange(len(roads.ids), dtype=np.int32), np.diff(roads.starts))
    by = np.argsort(roads.heads, kind="stable")
    roads._back = Roads(roads.ids, np.searchsorted(roads.heads[by], np.arange(len(roads.ids) + 1)), tails[by], [c[by] for c in roads.costs])
    return roads._back


def sweep(roads: Roads, seed: int, first: int, most: int | None = None, goal: int = -1, cap: Callable[[int], int] | None = None, inside: np.ndarray | None = None) -> np.ndarray:
    """Least packed costs (the cost numbered ``first``, then the other one) from a place to all, _FAR where it is not reached.

    ``most`` bounds the first cost; ``cap`` gives that bound once the cost of ``goal`` is known; only places ``inside`` are entered.
    """
    major, minor = roads.costs[first], roads.costs[1 - first]
    best = np.full(len(roads.ids), _FAR)
    best[seed] = 0
    spans = Spans(max(1, int(major[major > 0].min(initial=LABEL_MASK))))
    spans.put(np.zeros(1, np.int64), np.array([seed]))
    while spans:
        span, (front,) = spans.take()
        if most is not None and span * spans.width > most:
            break
        front = np.unique(front)
        front = front[(best[front] >> LABEL_BITS) // spans.width == span]
        while len(front):
            arc, tail = roads.leaving(front)
            to, old = roads.heads[arc], best[front][tail]
            if len(arc) and max(((old >> LABEL_BITS) + major[arc]).max(), ((old & LABEL_MASK) + minor[arc]).max()) > LABEL_MASK:
                raise RuntimeError(f"a path's cost exceeds {LABEL_MASK}: scale the weights down")
            new = old + (major[arc] << LABEL_BITS) + minor[arc]
            better = new < best[to]
            if most is not None:
                better &= (new >> LABEL_BITS) <= most
            if inside is not None:
                better &= inside[to]
            to, new = to[better], new[better]
            np.minimum.at(best, to, new)
            to = np.unique(to)
            when = best[to] >> LABEL_BITS
            now = when // spans.width == span
            spans.put(when[~now], to[~now])
            front = to[now]
        if cap is not None and most is None and best[goal] < _FAR and (best[goal] >> LABEL_BITS) // spans.width <= span:
            most = cap(int(best[goal] >> LABEL_BITS))
    if most is not None:
        best[(best >> LABEL_BITS) > most] = _FAR
    return best


def _parts(packed: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    far = packed == _FAR
    return np.where(far, _FAR, packed >> LABEL_BITS), np.where(far, _FAR, packed & LABEL_MASK)


def _some(rows: Iterable[np.ndarray], which: np.ndarray) -> list[np.ndarray]:
    return [c[which] for c in rows]


class Query:
    """One query on a network: the completions of its target, and the label search between its ends."""

    def __init__(self, roads: Roads, s: int, t: int, cap: Callable[[int], int] | None, within: bool = True):
        """``cap`` gives the time limit for the distance; ``within``: completions reach only as far as it allows."""
        self.roads, self.s, self.t = roads, s, t
        back = backwards(roads)
        tf = sweep(back, t, 0, goal=s, cap=cap if within else None)
        self.connected = bool(tf[s] < _FAR)
        if not self.connected:
            return
        self.dist = int(tf[s] >> LABEL_BITS)
        self.limit = cap(self.dist) if cap is not None else None
        # no answer is more outside than the shortest route, so farther completions don't matter
        of = sweep(back, t, 1, most=int(tf[s] & LABEL_MASK), inside=tf < _FAR)
        self.tf_t, self.tf_x = _parts(tf)
        self.of_x, self.of_t = _parts(of)
        self.made = self.kept = self.spans = 0
        self.trace: list[tuple[np.ndarray, ...]] | None = None

    def _run(self, admit, look, most: int) -> None:
        """Labels by time. ``admit(node, t, x)`` says which may still matter, ``look`` learns from kept labels and says which go on."""
        roads = self.roads
        w, wx = roads.costs
        spans = Spans(max(1, int(w.min(initial=LABEL_MASK))))
        least = np.full(len(roads.ids), _FAR)
        zero, none = np.zeros(1, np.int64), np.full(1, -1, np.int64)
        traced = self.trace is not None
        spans.put(zero, np.array([self.s], np.int32), zero, zero, *((none, none) if traced else ()))
        while spans:
            _, rows = spans.take()
            rows = _some(rows, (rows[2] < least[rows[0]]) & admit(*rows[:3]))
            if not len(rows[0]):
                continue
            # of equal labels the one of the least predecessor, if these are wanted
            rows = _some(rows, np.lexsort((*rows[4:2:-1], rows[2], rows[1], rows[0])))
            node, _, x = rows[:3]
            # a running minimum that starts again at each node: later nodes lie wholly below earlier ones
            level = x - np.cumsum(np.diff(node, prepend=node[0]) != 0) * (int(x.max()) + 1)
            keep = np.ones(len(node), bool)
            keep[1:] = level[1:] < np.minimum.accumulate(level)[:-1]
            rows = _some(rows, keep)
            node, t, x = rows[:3]
            np.minimum.at(least, node, x)
            self.kept += len(node)
            self.spans += 1
            if traced:
                self.trace.append(tuple(rows))
            go = look(node, t, x) & (node != self.t)
            node, t, x = node[go], t[go], x[go]
            self.made += len(node)
            if self.made > most:
                raise RuntimeError(f"more than {most} labels; tighten the limit or turn the rules on")
            arc, tail = roads.leaving(node)
            to, t2, x2 = roads.heads[arc], t[tail] + w[arc], x[tail] + wx[arc]
            fit = (x2 < least[to]) & admit(to, t2, x2)
            to, t2, x2, tail = to[fit], t2[fit], x2[fit], tail[fit]
            spans.put(t2, to, t2, x2, *((node[tail].astype(np.int64), t[tail]) if traced else ()))

    def bounded(self, rules: frozenset, settle: bool, most: int) -> tuple[int, int] | None:
        """(t, x) of the least outside time within the limit, of these the least time."""
        best = (int(self.tf_x[self.s]), self.dist)
        timed, bound = "time" in rules, "bound" in rules

        def admit(node: np.ndarray, t: np.ndarray, x: np.ndarray) -> np.ndarray:
            soonest = t + self.tf_t[node]
            fit = soonest <= self.limit if timed else soonest < _FAR
            if bound:
                outside = x + self.of_x[node]
                fit &= (outside < best[0]) | ((outside == best[0]) & (soonest < best[1]))
            return fit

        def look(node: np.ndarray, t: np.ndarray, x: np.ndarray) -> np.ndarray:
            nonlocal best
            late = t + self.of_t[node]
            fits = late <= self.limit
            for outside, time, ok in ((x + self.of_x[node], late, fits), (x + self.tf_x[node], t + self.tf_t[node], t + self.tf_t[node] <= self.limit)):
                if ok.any():
                    least = int(outside[ok].min())
                    best = min(best, (least, int(time[ok & (outside == least)].min())))
            return ~fits if settle else np.ones(len(node), bool)

        # the seed's own completion may answer the query, so it is looked at although it can't beat the first bound
        go = look(np.array([self.s]), np.zeros(1, np.int64), np.zeros(1, np.int64))
        if go[0]:
            self._run(admit, look, most)
        return best[1], best[0]

    def skyline(self, most: int) -> tuple[np.ndarray, np.ndarray]:
        """(t, x) of all routes that no other dominates, by time."""
        last = int(self.of_t[self.s])
        # cheapest[k]: least outside time of a known route that takes at most dist + k
        cheapest = np.full(last - self.dist + 1, _FAR)
        cheapest[-1] = self.of_x[self.s]
        cheapest[0] = self.tf_x[self.s] if last > self.dist else self.of_x[self.s]
        cheapest = np.minimum.accumulate(cheapest)

        def admit(node: np.ndarray, t: np.ndarray, x: np.ndarray) -> np.ndarray:
            soonest = t + self.tf_t[node]
            fit = soonest <= last
            return fit & (x + self.of_x[node] < cheapest[np.where(fit, soonest - self.dist, 0)])

        def look(node: np.ndarray, t: np.ndarray, x: np.ndarray) -> np.ndarray:
            nonlocal cheapest
            low = len(cheapest)
            for time, outside in ((t + self.tf_t[node], x + self.tf_x[node]), (t + self.of_t[node], x + self.of_x[node])):
                at = time - self.dist
                new = at < len(cheapest)
                new[new] = outside[new] < cheapest[at[new]]
                if new.any():
                    np.minimum.at(cheapest, at[new], outside[new])
                    low = min(low, int(at[new].min()))
            if low < len(cheapest):
                cheapest[low:] = np.minimum.accumulate(cheapest[low:])
            return np.ones(len(node), bool)

        if last > self.dist and cheapest[0] > cheapest[-1]:
            self._run(admit, look, most)
        drops = np.flatnonzero(np.diff(cheapest, prepend=_FAR) < 0)
        return drops + self.dist, cheapest[drops]


_ANSWERS = "qid long, t long, x long, dist long, made long, kept long, spans long"
_LABELS = "qid long, node long, t long, x long, pred_node long, pred_t long"


def _each(roads: Roads, queries: DataFrame, skyline: bool, mode: str, rules: frozenset, settle: bool, most: int, labels: bool) -> DataFrame:
    handed = queries.sparkSession.sparkContext.broadcast(roads)
    given = F.lit(0) if skyline else F.col("eps_pm" if mode == "relative" else "slack")
    names = [c.split()[0] for c in (_LABELS if labels else _ANSWERS).split(", ")]

    def found(q: Query | None, qid: int, at: np.ndarray) -> Iterator[list]:
        if q is None:  # both ends are one node without arcs
            yield [[qid], [0], [0], [0], [0], [0], [0]] if not labels else [[qid], at[:1], [0], [0], [None], [None]]
            return
        q.trace = [] if labels else None
        if skyline:
            t, x = q.skyline(most)
        else:
            t, x = (np.array([c]) for c in q.bounded(rules, settle, most))
        for node, t, x, pred, pred_t in q.trace or ():
            none = pred < 0
            yield [np.full(len(node), qid), q.roads.ids[node], t, x, pa.array(q.roads.ids[np.maximum(pred, 0)], mask=none), pa.array(pred_t, mask=none)]
        if not labels:
            once = (np.arange(len(t)) == 0).astype(np.int64)
            yield [np.full(len(t), qid), t, x, np.full(len(t), q.dist), once * q.made, once * q.kept, once * q.spans]

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        network = handed.value
        for batch in batches:
            for qid, s, t, more in zip(*(c.to_pylist() for c in batch.columns)):
                at, known = network.places(np.array([s, t]))
                if known.all():
                    cap = None if skyline else (lambda d: (1000 + more) * d // 1000) if mode == "relative" else (lambda d: d + more)  # noqa: B023
                    query = Query(network, int(at[0]), int(at[1]), cap, "time" in rules)
                    if not query.connected:
                        continue
                elif s == t:
                    query, at = None, np.array([s])
                else:
                    continue
                for columns in found(query, qid, at):
                    arrays = [c if isinstance(c, pa.Array) else pa.array(c, pa.int64()) for c in columns]
                    for k in range(0, len(arrays[0]), _ROWS):
                        yield pa.RecordBatch.from_arrays([a.slice(k, _ROWS) for a in arrays], names=names)

    return _spread(queries.select("qid", "s", "t", given.cast("long").alias("more"))).mapInArrow(run, _LABELS if labels else _ANSWERS)


def bounded(roads: Roads, queries: DataFrame, mode: str, rules: frozenset, settle: bool, most: int) -> tuple[DataFrame, DataFrame]:
    """Answers (qid, t, x, dist, made, kept, spans) of the connected queries, written once, and their labels, made when they are read."""
    given = (roads, queries, False, mode, rules, settle, most)
    return storage.cut(_each(*given, False)), _each(*given, True)


def skylines(roads: Roads, queries: DataFrame, most: int) -> tuple[DataFrame, DataFrame]:
    """As ``bounded``: an answer is a route (t, x) that no other dominates; counters stand in a query's first row, others have 0."""
    given = (roads, queries, True, "relative", frozenset({"time"}), False, most)
    return storage.cut(_each(*given, False)), _each(*given, True)
