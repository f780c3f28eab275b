"""Suffix arrays and common prefixes by external induced sorting.

The left-most S suffixes of a text are ordered by the names of the substrings between them, by recursion on the sequence of names
where names repeat; all L and then all S suffixes are induced from them. Each tuple (start, common prefix) that waits for its turn
stands in a priority queue keyed by (character, arrival); a queue is a pair of arrays with one run of slots for each character, so
that the next tuples are always side by side. Common prefixes go through all levels: a level's seeds get theirs from the
recursion on names, and every induced suffix from the least prefix between its source and the source before it.

Every array of a level (text, types, names, queues, order, tables by character) lies in a file as soon as it exceeds the memory bound, and is read and
written in blocks; what stays in memory are blocks, and runs of at most ``RUN`` keys while names are sorted. So a text may be far
larger than memory.
"""

from __future__ import annotations

import tempfile
from collections.abc import Callable, Iterator

import numpy as np

BLOCK = 1 << 16
RUN = 1 << 20
_CAP = 255
_CHAIN = 200


class Scratch:
    """Arrays of bounded size in memory, larger ones in files of a folder."""

    def __init__(self, folder: str, bound: int):
        self.folder, self.bound, self.made = folder, bound, 0

    def array(self, size: int, kind: type, fill: int | None = None) -> np.ndarray:
        if size * np.dtype(kind).itemsize <= self.bound:
            return np.empty(size, kind) if fill is None else np.full(size, fill, kind)
        self.made += 1
        out = np.memmap(f"{self.folder}/array-{self.made}", kind, "w+", shape=(size,)).view(np.ndarray)
        if fill:
            for a, b in blocks(size):
                out[a:b] = fill
        return out

    def below(self) -> Scratch:
        return Scratch(tempfile.mkdtemp(dir=self.folder), self.bound)


def blocks(size: int) -> Iterator[tuple[int, int]]:
    for a in range(0, size, BLOCK):
        yield a, min(size, a + BLOCK)


def _index(n: int) -> type:
    return np.int32 if n < 1 << 31 else np.int64


def _types(text: np.ndarray, work: Scratch) -> np.ndarray:
    """1 for S suffixes (smaller than their successor), 0 for L suffixes; the last suffix is S."""
    n = len(text)
    out = work.array(n, np.uint8)
    out[n - 1] = 1
    high = n - 1
    while high > 0:
        low = max(0, high - BLOCK)
        step = np.sign(np.diff(text[low : high + 1].astype(np.int64)))
        at = np.where(step != 0, np.arange(len(step)), len(step))
        behind = np.minimum.accumulate(at[::-1])[::-1]  # a run of equal characters has the type of the step behind it
        out[low:high] = np.append(step, 1 if out[high] else -1)[behind] > 0
        high = low
    return out


def _left_most(kinds: np.ndarray, work: Scratch) -> np.ndarray:
    """Places of S suffixes whose predecessor is L."""
    n = len(kinds)

    def found(a: int, b: int) -> np.ndarray:
        part = kinds[max(a - 1, 0) : b]
        return np.flatnonzero((part[1:] == 1) & (part[:-1] == 0)) + max(a, 1)

    out = work.array(sum(len(found(a, b)) for a, b in blocks(n)), _index(n))
    done = 0
    for a, b in blocks(n):
        places = found(a, b)
        out[done : done + len(places)] = places
        done += len(places)
    return out


def in_order(keys: np.ndarray, ids: np.ndarray, work: Scratch) -> Iterator[tuple[np.ndarray, np.ndarray, int]]:
    """(keys, ids, size) in rising order; size is 0 where a block holds whole groups of equal keys, else all of it has one key, which ``size`` rows share.

    Sorted runs are cut at sampled keys; what lies between two cuts is sorted in memory, and rows of a cut's own key pass through.
    """
    n = len(keys)
    if n <= RUN:
        by = np.argsort(keys, kind="stable")
        yield keys[by], ids[by], 0
        return
    sorted_keys, sorted_ids = work.array(n, keys.dtype), work.array(n, ids.dtype)
    bounds, samples = [*range(0, n, RUN), n], []
    for a, b in zip(bounds[:-1], bounds[1:]):
        part = np.array(keys[a:b])
        by = np.argsort(part, kind="stable")
        part = part[by]
        sorted_keys[a:b], sorted_ids[a:b] = part, ids[a:b][by]
        samples.append(part[:: max(1, RUN // 64)])
    cuts = np.unique(np.sort(np.concatenate(samples))[16::32])
    at = list(bounds[:-1])
    for cut in [*cuts, None]:
        lows = [b if cut is None else a + int(np.searchsorted(sorted_keys[a:b], cut, "left")) for a, b in zip(at, bounds[1:])]
        part = np.concatenate([sorted_keys[a:b] for a, b in zip(at, lows)])
        by = np.argsort(part, kind="stable")
        yield part[by], np.concatenate([sorted_ids[a:b] for a, b in zip(at, lows)])[by], 0
        if cut is None:
            return
        highs = [a + int(np.searchsorted(sorted_keys[a:b], cut, "right")) for a, b in zip(lows, bounds[1:])]
        total = sum(b - a for a, b in zip(lows, highs))
        for a, b in zip(lows, highs):
            for i in range(a, b, RUN):
                j = min(b, i + RUN)
                yield np.array(sorted_keys[i:j]), np.array(sorted_ids[i:j]), total
        at = highs


def _packed(text: np.ndarray, kinds: np.ndarray, begin: np.ndarray, end: np.ndarray, bits: int, count: int) -> np.ndarray:
    """The next ``count`` characters, each with its type behind it (of equal characters L is smaller); zeros past the end."""
    out = np.zeros(len(begin), np.uint64)
    last = len(text) - 1
    for d in range(count):
        at = np.minimum(begin + d, last)
        value = 2 * text[at].astype(np.uint64) + kinds[at] + np.uint64(1)
        out = (out << np.uint64(bits)) | np.where(begin + d < end, value, np.uint64(0))
    return out


def _names(text: np.ndarray, kinds: np.ndarray, marks: np.ndarray, chars: int, work: Scratch) -> tuple[np.ndarray, int]:
    """Ranks, without gaps, of the substrings from each left-most S suffix to the next one, and how many different ones there are.

    Substrings are compared a few characters at a time; a group of equal ones splits in place, as its rank leaves room for its members.
    """
    m, n = len(marks), len(text)
    kind = _index(m)
    bits = (2 * chars + 1).bit_length()
    rank = work.array(m, kind)
    still = work.array(m, kind)  # members of groups that are not told apart yet
    count, open_, done = 63 // bits, 0, 0
    rank_bits = max(1, int(m).bit_length())
    if rank_bits + bits > 64:
        raise ValueError("a text this long has to be dealt to several shards")

    def stops(which: np.ndarray) -> np.ndarray:
        return np.where(which + 1 < m, marks[np.minimum(which + 1, m - 1)].astype(np.int64) + 1, n)

    keys = work.array(m, np.uint64)
    ids = work.array(m, kind)
    for a, b in blocks(m):
        which = np.arange(a, b)
        keys[a:b] = _packed(text, kinds, marks[a:b].astype(np.int64), stops(which), bits, count)
        ids[a:b] = which
    first = True
    while first or open_:
        place, old, old_at = 0, -1, 0  # sorted rows so far; the group they belonged to before, and where it began
        left = 0
        reached = done + count
        low_bits = 0 if first else bits * count
        fresh_still = work.array(m if first else open_, kind)
        same_key, same_at = None, 0  # the group that lies in several blocks, and where it began
        for part, members, size in in_order(keys, ids, work):
            k = len(part)
            if not k:
                continue
            group = (part >> np.uint64(low_bits)).astype(np.int64) if not first else np.zeros(k, np.int64)
            heads = np.flatnonzero(np.append(True, part[1:] != part[:-1]))
            # where each old group began: a change of group inside the block, or carried over
            turn = np.flatnonzero(np.append(group[0] != old, group[1:] != group[:-1]))
            begun = np.full(k, old_at, np.int64)
            if len(turn):
                begun[turn[0] :] = place + np.repeat(turn, np.diff(np.append(turn, k)))
            sizes = np.diff(np.append(heads, k))
            start = place + np.repeat(heads, sizes)
            if size:
                if same_key is None or part[0] != same_key:
                    same_key, same_at = part[0], place
                start = np.full(k, same_at)
                several = np.full(k, size > 1)
            else:
                several = np.repeat(sizes > 1, sizes)
            rank[members] = (start if first else group + start - begun).astype(kind)
            going = members[several]
            going = going[marks[going].astype(np.int64) + reached < stops(going)]
            fresh_still[left : left + len(going)] = going
            left += len(going)
            old, old_at = int(group[-1]), int(begun[-1])
            place += k
        done, first, open_ = reached, False, left
        still = fresh_still[:open_]
        if open_:
            count = max(1, (64 - rank_bits) // bits)
            keys, ids = work.array(open_, np.uint64), work.array(open_, kind)
            for a, b in blocks(open_):
                which = np.array(still[a:b]).astype(np.int64)
                nxt = _packed(text, kinds, marks[which].astype(np.int64) + done, stops(which), bits, count)
                keys[a:b] = (rank[which].astype(np.uint64) << np.uint64(bits * count)) | nxt
                ids[a:b] = which
    used = work.array(m, np.uint8, 0)
    for a, b in blocks(m):
        used[rank[a:b]] = 1
    dense, total = work.array(m, kind), 0
    for a, b in blocks(m):
        sums = total + np.cumsum(used[a:b], dtype=np.int64)
        dense[a:b] = sums - 1
        total = int(sums[-1])
    for a, b in blocks(m):
        rank[a:b] = dense[rank[a:b]]
    return rank, total


def _common(text: np.ndarray, x: np.ndarray, y: np.ndarray, most: np.ndarray) -> np.ndarray:
    """Common prefix of suffixes x[i] and y[i] (which differ), up to most[i]."""
    out = np.zeros(len(x), np.int64)
    alive, k, n = np.flatnonzero(most > 0), 0, len(text)
    while len(alive):
        a, b = x[alive] + k, y[alive] + k
        inside = (a < n) & (b < n)
        alive, a, b = alive[inside], a[inside], b[inside]
        alive = alive[text[a] == text[b]]
        k += 1
        out[alive] = k
        alive = alive[most[alive] > k]
    return out


def _tally(counts: np.ndarray, values: np.ndarray) -> None:
    found, times = np.unique(values, return_counts=True)
    counts[found] += times


def _running(counts: np.ndarray, work: Scratch) -> np.ndarray:
    """Sums of all counts before each one, and of all of them."""
    out, total = work.array(len(counts) + 1, np.int64), 0
    out[0] = 0
    for a, b in blocks(len(counts)):
        out[a + 1 : b + 1] = total + np.cumsum(counts[a:b])
        total = int(out[b])
    return out


def _added(x: np.ndarray, y: np.ndarray, work: Scratch) -> np.ndarray:
    out = work.array(len(x), np.int64)
    for a, b in blocks(len(x)):
        out[a:b] = x[a:b] + y[a:b]
    return out


class _Queue:
    """Tuples (start, common prefix) by character and arrival; a character's slots lie side by side, in order of arrival."""

    def __init__(self, sizes: np.ndarray, kind: type, work: Scratch):
        self.begin = _running(sizes, work)
        self.end = work.array(len(sizes), np.int64)
        for a, b in blocks(len(sizes)):
            self.end[a:b] = self.begin[a:b]
        self.start = work.array(int(self.begin[-1]), kind)
        self.prefix = work.array(int(self.begin[-1]), np.uint8)


class _Scan:
    """One direction of induction: what is scanned in order sends its predecessors into the queue, with their common prefixes.

    The least prefix since the last tuple that was sent to a character comes from a falling stack of minima (prefixes are capped, so
    it holds at most as many entries as there are values) and, inside a block, from a table of minima over powers of two.
    """

    def __init__(self, queue: _Queue, most: int, work: Scratch):
        self.queue, self.most = queue, most
        self.last = work.array(len(queue.end), np.int64, -1)
        self.at = 0
        self.stack_at, self.stack = np.zeros(0, np.int64), np.zeros(0, np.uint8)

    def send(self, starts: np.ndarray, prefixes: np.ndarray, target: np.ndarray) -> None:
        """starts in scan order, with the prefix that each shares with the one before it; target: the predecessor's character, -1 for none."""
        n = len(starts)
        if not n:
            return
        sent = (target >= 0).nonzero()[0]
        if len(sent):
            chars = target[sent]
            by = np.argsort(chars.astype(np.uint16), kind="stable") if len(self.last) < 1 << 16 else np.argsort(chars, kind="stable")
            place, chars = sent[by], chars[by]
            heads = np.flatnonzero(np.append(True, chars[1:] != chars[:-1]))
            sizes = np.diff(np.append(heads, len(chars)))
            least = self._between(prefixes, place, heads, chars[heads])
            slot = np.repeat(self.queue.end[chars[heads]] - heads, sizes) + np.arange(len(chars))
            self.queue.start[slot] = starts[place] - 1
            self.queue.prefix[slot] = np.minimum(least.astype(np.int64) + 1, self.most)
            self.queue.end[chars[heads]] += sizes
            self.last[chars[heads]] = self.at + place[heads + sizes - 1]
        # minima from here on backwards: of each value the last place counts
        back = np.minimum.accumulate(prefixes[::-1])[::-1]
        keep = np.flatnonzero((prefixes == back) & np.append(back[:-1] < back[1:], True))
        older = self.stack < back[0]
        self.stack_at = np.concatenate([self.stack_at[older], self.at + keep])
        self.stack = np.concatenate([self.stack[older], prefixes[keep]])
        self.at += n

    def _between(self, prefixes: np.ndarray, place: np.ndarray, heads: np.ndarray, chars: np.ndarray) -> np.ndarray:
        """For each sent place the least prefix since the place before it that was sent to the same character; 0 for a first one."""
        out = np.empty(len(place), np.uint8)
        inner = np.ones(len(place), bool)
        inner[heads] = False
        to = inner.nonzero()[0]
        if len(to) and len(prefixes) <= 2048:
            ranges = np.empty(2 * len(to), np.int64)
            ranges[::2], ranges[1::2] = place[to - 1] + 1, place[to] + 1
            if ranges.max() == len(prefixes):  # reduceat wants every end inside
                prefixes = np.append(prefixes, np.uint8(_CAP))
            out[to] = np.minimum.reduceat(prefixes, ranges)[::2]
        elif len(to):
            low, high = place[to - 1] + 1, place[to]
            span = high - low + 1
            level = np.frexp(span.astype(np.float64))[1] - 1
            table, values = prefixes, np.empty(len(to), np.uint8)
            for k in range(int(level.max()) + 1):
                now = level == k
                if now.any():
                    values[now] = np.minimum(table[low[now]], table[high[now] - (1 << k) + 1])
                table = np.minimum(table[: -(1 << k)], table[1 << k :])
            out[to] = values
        first = place[heads]
        run = np.minimum.accumulate(prefixes)[first]
        since = self.last[chars]
        behind = np.searchsorted(self.stack_at, since, side="right")
        out[heads] = np.where(since >= 0, np.minimum(run, np.append(self.stack, _CAP)[behind]), 0)
        return out


def _closed(starts: np.ndarray, step: np.ndarray, kind: np.ndarray, targets: Callable[[np.ndarray], np.ndarray], steps: Callable[[np.ndarray], np.ndarray]) -> tuple[np.ndarray, ...] | None:
    """All tuples of a range of characters in scan order, those included that tuples of the range send to it: (starts, step, kind, given, targets).

    step counts characters in scan direction; kind is 0 for tuples of the queue, 2 for the others of a character, which come behind them, and 1
    for what the range sends itself, in order of the sources. given: the place among what was passed in, -1 for kind 1. None if
    chains inside the range are long. Each pass settles the order of one further link of all chains.
    """
    waves = [(starts, step, kind, np.full(len(starts), -1), targets(starts))]
    count = len(starts)
    while True:
        last, _, _, _, goal = waves[-1]
        to = steps(goal)
        new = (to >= 0).nonzero()[0]
        if not len(new):
            break
        if len(waves) > _CHAIN:
            return None
        found = last[new] - 1
        waves.append((found, to[new], np.ones(len(new), kind.dtype), count - len(last) + new, targets(found)))
        count += len(new)
    given = np.append(np.arange(len(starts)), np.full(count - len(starts), -1))
    if len(waves) == 1:
        order = np.argsort((step << 2) | kind, kind="stable")
        return starts[order], step[order], kind[order], given[order], waves[0][4][order]
    level = np.repeat(np.arange(len(waves)), [len(w[0]) for w in waves])
    starts, step, kind, source, goal = (np.concatenate([w[k] for w in waves]) for k in range(5))
    key = (step << 36) | (kind << 34)
    order = np.argsort(key | np.where(source < 0, np.arange(count), 0))
    rank = np.empty(count, np.int64)
    rank[order] = np.arange(count)
    # a character's tuples keep their places together: only where chains are longer, the order inside is settled further
    heads = np.append(True, step[order][1:] != step[order][:-1]).nonzero()[0]
    deepest = np.repeat(np.maximum.reduceat(level[order], heads), np.diff(np.append(heads, count)))
    place = np.arange(count)
    for depth in range(1, len(waves)):
        place = place[deepest[place] >= depth]
        own = order[place]
        own = own[np.argsort(key[own] | np.where(source[own] < 0, own, rank[source[own]]))]
        order[place] = own
        rank[own] = place
    return starts[order], step[order], kind[order], given[order], goal[order]


def _prefixes(text: np.ndarray, starts: np.ndarray, step: np.ndarray, kind: np.ndarray, given: np.ndarray, known: np.ndarray, most: int) -> np.ndarray:
    """Prefixes in scan order: known ones, and by comparison where a character's second kind begins and for what a range sent itself."""
    same = np.append(False, step[1:] == step[:-1])
    turn = np.append(True, kind[1:] != kind[:-1]) | ~same
    out = known[np.maximum(given, 0)]
    ask = same & ((kind == 1) | turn)
    out[~same] = 0
    at = ask.nonzero()[0]
    if len(at):
        out[at] = _common(text, starts[at - 1], starts[at], np.full(len(at), most))
    return out


def _up(text: np.ndarray, kinds: np.ndarray, seeds: np.ndarray, shared: np.ndarray, sizes: np.ndarray, most: int, work: Scratch) -> _Queue:
    """All L suffixes, from the ordered left-most S suffixes: characters rise, a character's L suffixes come before its S suffixes."""
    chars = len(sizes)
    queue = _Queue(sizes, seeds.dtype, work)
    scan = _Scan(queue, most, work)
    counts = work.array(chars, np.int64, 0)
    for a, b in blocks(len(seeds)):
        _tally(counts, text[seeds[a:b]])
    seeded = _running(counts, work)
    total = _added(queue.begin, seeded, work)

    def targets(starts: np.ndarray) -> np.ndarray:
        before = np.maximum(starts - 1, 0)
        return np.where((starts > 0) & (kinds[before] == 0), text[before].astype(np.int64), -1)

    def alone(c: int) -> None:
        """One character, block by block: its own L suffixes may send further ones to it."""
        at = int(queue.begin[c])
        while at < queue.end[c]:
            to = min(int(queue.end[c]), at + BLOCK)
            starts, prefixes = np.array(queue.start[at:to]).astype(np.int64), np.array(queue.prefix[at:to])
            if at == queue.begin[c]:
                prefixes[0] = 0
                queue.prefix[at] = 0
            scan.send(starts, prefixes, targets(starts))
            at = to
        for a in range(int(seeded[c]), int(seeded[c + 1]), BLOCK):
            b = min(int(seeded[c + 1]), a + BLOCK)
            starts, prefixes = np.array(seeds[a:b]).astype(np.int64), np.array(shared[a:b])
            if a == seeded[c]:
                last = queue.start[at - 1 : at].astype(np.int64)
                prefixes[0] = _common(text, last, starts[:1], np.array([most]))[0] if at > queue.begin[c] else 0
            scan.send(starts, prefixes, targets(starts))

    c, want = 0, BLOCK
    while c < chars:
        high = int(np.searchsorted(total, total[c] + want, side="right")) - 1
        found = None
        if high > c:
            span = np.arange(c, high)
            slot = np.arange(queue.begin[c], queue.begin[high])
            l_char = np.repeat(span, sizes[c:high])
            filled = slot < queue.end[l_char]
            l_char, slot = l_char[filled], slot[filled]
            s_char = np.repeat(span, counts[c:high])
            seed = slice(int(seeded[c]), int(seeded[high]))
            kind = np.repeat(np.array([0, 2]), [len(slot), len(s_char)])
            starts = np.concatenate([queue.start[slot], seeds[seed]]).astype(np.int64)
            found = _closed(starts, np.concatenate([l_char, s_char]) - c, kind, targets, lambda goal, c=c, high=high: np.where((goal >= c) & (goal < high), goal - c, -1))
        if found is None:
            want = want if high <= c else max(256, want // 4)
            alone(c)
            c += 1
            continue
        want = min(BLOCK, 2 * want)
        starts, step, kind, given, goal = found
        if len(starts):
            scan.send(starts, _prefixes(text, starts, step, kind, given, np.concatenate([queue.prefix[slot], shared[seed]]), most), goal)
        c = high
    return queue


def _down(text: np.ndarray, kinds: np.ndarray, larger: _Queue, sizes: np.ndarray, most: int, work: Scratch) -> _Queue:
    """All S suffixes but the last one, in falling order, from the L suffixes: characters fall, S suffixes come before L suffixes."""
    chars = len(sizes)
    queue = _Queue(sizes, larger.start.dtype, work)
    scan = _Scan(queue, most, work)
    total = _added(queue.begin, larger.begin, work)

    def targets(starts: np.ndarray) -> np.ndarray:
        before = np.maximum(starts - 1, 0)
        return np.where((starts > 0) & (kinds[before] == 1), text[before].astype(np.int64), -1)

    def falling(a: int, b: int) -> tuple[np.ndarray, np.ndarray]:
        """L suffixes of slots a..b-1 from the last one, each with the prefix it shares with the one above it."""
        above = np.array(larger.prefix[a + 1 : min(b + 1, len(larger.prefix))])
        above = np.append(above, np.zeros(b - a - len(above), np.uint8))
        return np.array(larger.start[a:b])[::-1].astype(np.int64), above[::-1].copy()

    def alone(c: int) -> None:
        at = int(queue.begin[c])
        while at < queue.end[c]:
            to = min(int(queue.end[c]), at + BLOCK)
            starts, prefixes = np.array(queue.start[at:to]).astype(np.int64), np.array(queue.prefix[at:to])
            if at == queue.begin[c]:
                prefixes[0] = 0
                queue.prefix[at] = 0
            scan.send(starts, prefixes, targets(starts))
            at = to
        begin, end = int(larger.begin[c]), int(larger.begin[c + 1])
        for b in range(end, begin, -BLOCK):
            a = max(begin, b - BLOCK)
            starts, prefixes = falling(a, b)
            if b == end:
                prefixes[0] = _common(text, queue.start[at - 1 : at].astype(np.int64), starts[:1], np.array([most]))[0] if at > queue.begin[c] else 0
            scan.send(starts, prefixes, targets(starts))

    c, want = chars, BLOCK  # characters from c on are done
    while c > 0:
        low = int(np.searchsorted(total, total[c] - want, side="left"))
        found = None
        if low < c:
            span = np.arange(low, c)
            slot = np.arange(queue.begin[low], queue.begin[c])
            s_char = np.repeat(span, sizes[low:c])
            filled = slot < queue.end[s_char]
            s_char, slot = s_char[filled], slot[filled]
            l_start, l_prefix = falling(int(larger.begin[low]), int(larger.begin[c]))
            l_char = np.repeat(span, np.diff(larger.begin[low : c + 1]))[::-1]
            kind = np.repeat(np.array([0, 2]), [len(slot), len(l_char)])
            starts = np.concatenate([queue.start[slot].astype(np.int64), l_start])
            found = _closed(starts, c - 1 - np.concatenate([s_char, l_char]), kind, targets, lambda goal, c=c, low=low: np.where((goal >= low) & (goal < c), c - 1 - goal, -1))
        if found is None:
            want = want if low >= c else max(256, want // 4)
            alone(c - 1)
            c -= 1
            continue
        want = min(BLOCK, 2 * want)
        starts, step, kind, given, goal = found
        if len(starts):
            scan.send(starts, _prefixes(text, starts, step, kind, given, np.concatenate([queue.prefix[slot], l_prefix]), most), goal)
        c = low
    return queue


def sorted_suffixes(text: np.ndarray, chars: int, work: Scratch, most: int) -> tuple[np.ndarray, np.ndarray]:
    """The suffix array of ``text`` (integers below ``chars``), and each suffix's common prefix with the one before it, up to ``most``.

    The text must end with a 0 that occurs nowhere else; ``most`` is at most 254.
    """
    n = len(text)
    kind = _index(n)
    order, common = work.array(n, kind), work.array(n, np.uint8)
    if n == 1:
        order[0] = common[0] = 0
        return order, common
    kinds = _types(text, work)
    marks = _left_most(kinds, work)
    m = len(marks)
    names, different = _names(text, kinds, marks, chars, work)
    if different == m:
        by_name = work.array(m, names.dtype)
        for a, b in blocks(m):
            by_name[names[a:b]] = np.arange(a, b)
        equal = work.array(m, np.uint8, 0)
    else:
        by_name, equal = sorted_suffixes(names, different, work.below(), most)
    seeds, shared = work.array(m, kind), work.array(m, np.uint8)
    for a, b in blocks(m):
        now = by_name[a:b].astype(np.int64)
        seeds[a:b] = marks[now]
        before = np.append(by_name[a - 1] if a else now[0], now[:-1]).astype(np.int64)
        same = equal[a:b].astype(np.int64)
        x, y = np.minimum(before + same, m - 1), np.minimum(now + same, m - 1)
        known = np.minimum(marks[x].astype(np.int64) - marks[before], most)
        more = _common(text, marks[x].astype(np.int64), marks[y].astype(np.int64), most - known)
        shared[a:b] = np.minimum(known + more, most)
    shared[0] = 0
    l_sizes, s_sizes = work.array(chars, np.int64, 0), work.array(chars, np.int64, 0)
    for a, b in blocks(n):
        part, small = text[a:b], kinds[a:b] == 1
        _tally(l_sizes, part[~small])
        _tally(s_sizes, part[small])
    larger = _up(text, kinds, seeds, shared, l_sizes, most, work)
    s_sizes[0] = 0  # the last suffix has no successor to be induced from
    smaller = _down(text, kinds, larger, s_sizes, most, work)
    # by character: the last suffix, L suffixes in order of arrival, S suffixes against it
    order[0], common[0] = n - 1, 0
    low, want = 1, BLOCK
    total = _added(larger.begin, smaller.begin, work)
    while low < chars:
        high = max(low + 1, int(np.searchsorted(total, total[low] + want, side="right")) - 1)
        span = np.arange(low, high)
        base = 1 + int(total[low])
        for x in range(int(larger.begin[low]), int(larger.begin[high]), BLOCK):
            slots = np.arange(x, min(x + BLOCK, int(larger.begin[high])))
            own = np.searchsorted(larger.begin[low : high + 1], slots, side="right") - 1 + low
            to = base + (slots - larger.begin[low]) + (smaller.begin[own] - smaller.begin[low])
            order[to], common[to] = larger.start[slots], np.where(slots == larger.begin[own], 0, larger.prefix[slots])
        for x in range(int(smaller.begin[low]), int(smaller.begin[high]), BLOCK):
            slots = np.arange(x, min(x + BLOCK, int(smaller.begin[high])))
            own = np.searchsorted(smaller.begin[low : high + 1], slots, side="right") - 1 + low
            to = base + (smaller.begin[own + 1] - 1 - slots) + (smaller.begin[own] - smaller.begin[low]) + (larger.begin[own + 1] - larger.begin[low])
            order[to] = smaller.start[slots]
            inner = slots > smaller.begin[own]
            common[to[inner] + 1] = smaller.prefix[slots[inner]]
        # the least S suffix of a character against its last L suffix
        owner = span[s_sizes[low:high] > 0]
        place = base + (larger.begin[owner + 1] - larger.begin[low]) + (smaller.begin[owner] - smaller.begin[low])
        common[place] = 0
        at = place[l_sizes[owner] > 0]
        if len(at):
            common[at] = _common(text, order[at - 1].astype(np.int64), order[at].astype(np.int64), np.full(len(at), most))
        low = high
    return order, common
