"""External suffix sorting by induction, with common prefixes carried along.

Suffixes travel as tuples (position, common prefix with the tuple before). They wait in queues by first symbol, each
filled in rank order, so that the front of the lowest queue is the lowest tuple left: together the queues are a
priority queue. What waits for symbols not yet reached lies in spools, one for a range of symbols, which go to files when they
hold more than `memory` together; only the range being read is held as queues.

Inducing takes a block of tuples, deals their predecessors to the queues by a stable sort, and gives each the smallest
common prefix since the tuple before it in its queue, plus one. Left-type suffixes are induced from the sorted LMS
suffixes in ascending order, right-type ones from these in descending order. LMS suffixes are sorted by inducing their
substrings, naming these by comparing neighbours, and recursing into the string of names; the recursion's common
prefixes, counted in names, become distances in the text, and only what follows the equal names is compared. The
recursion ends where a string of names fits into `memory`; there it is ordered by ranks of doubled length.

Prefixes count up to `cap`, and suffixes that share so much may come in any order. Text, types, names and results lie in
mapped files once they are larger than `memory`, so a string may be far larger than that.
"""

from __future__ import annotations

import os
import tempfile
from bisect import bisect_right
from collections import deque
from collections.abc import Iterator

import numpy as np

RANGES = 256
BLOCK = 1 << 20


class Scratch:
    """Arrays and files of one sort. Arrays over `memory` are mapped; spools are written when all of them together hold
    more than that. A file loses its name once it is mapped, so it goes with the last array that needs it."""

    def __init__(self, folder: str, memory: int):
        self.folder, self.memory, self.held, self.n = folder, memory, 0, 0

    def path(self) -> str:
        self.n += 1
        return os.path.join(self.folder, f"f{self.n}")

    def array(self, n: int, kind) -> np.ndarray:
        if n * np.dtype(kind).itemsize <= self.memory:
            return np.zeros(n, kind)
        path = self.path()
        out = np.memmap(path, kind, "w+", shape=(n,))
        os.unlink(path)
        return out


class Spool:
    """Arrays of some kinds in order of arrival."""

    def __init__(self, scratch: Scratch, kinds: tuple, least: int = 0):
        self.scratch, self.kinds, self.least = scratch, kinds, least  # fewer bytes than `least` are not worth a write
        self.parts: list[tuple[np.ndarray, ...]] = []
        self.held = self.n = 0
        self.paths: list[str] = []

    def put(self, *arrays: np.ndarray) -> None:
        if len(arrays[0]):
            self.parts.append(arrays)
            self.n += len(arrays[0])
            self._hold(sum(len(arrays[0]) * np.dtype(k).itemsize for k in self.kinds))
            if self.scratch.held > self.scratch.memory and self.held > self.least:
                self._write()

    def _hold(self, more: int) -> None:
        self.held += more
        self.scratch.held += more

    def _write(self) -> None:
        self.paths = self.paths or [self.scratch.path() for _ in self.kinds]
        for k, path in enumerate(self.paths):
            with open(path, "ab") as f:
                for p in self.parts:
                    f.write(np.ascontiguousarray(p[k], self.kinds[k]).data)
        self.parts = []
        self._hold(-self.held)

    def take(self) -> list[np.ndarray]:
        """All that has arrived, mapped if some of it is in files."""
        if self.paths:
            self._write()
            out = [np.memmap(p, k, "r", shape=(self.n,)) for p, k in zip(self.paths, self.kinds)]
            for p in self.paths:
                os.unlink(p)
            return out
        self._hold(-self.held)
        if len(self.parts) == 1:
            return list(self.parts[0])
        return [np.concatenate([p[k] for p in self.parts] or [np.zeros(0, kind)]) for k, kind in enumerate(self.kinds)]


def right_types(t: np.ndarray, scratch: Scratch) -> np.ndarray:
    """True where the suffix is smaller than its successor; the end counts as smallest, so the last is left-type."""
    n = len(t)
    out = scratch.array(n, bool)
    after, kind = None, False  # the first symbol of the block behind, and its type
    for a in range((n - 1) // BLOCK * BLOCK, -1, -BLOCK):
        part = np.asarray(t[a : a + BLOCK])
        change = np.flatnonzero(part[1:] != part[:-1])
        ends = np.append(change, len(part) - 1)
        last = kind if after is None or after == part[-1] else bool(part[-1] < after)
        run_type = np.append(part[change] < part[change + 1], last)
        out[a : a + len(part)] = np.repeat(run_type, np.diff(np.append(-1, ends)))
        after, kind = part[0], bool(out[a])
    return out


class Queues:
    """The tuples of one pass: spools for ranges of symbols ahead, queues for those of the range being read."""

    def __init__(self, t: np.ndarray, size: int, down: bool, cap: int, scratch: Scratch):
        self.t, self.size, self.down, self.cap, self.scratch = t, size, down, cap, scratch
        self.n_ranges = min(size, RANGES)
        self.spools: dict[int, Spool] = {}
        self.here: dict[int, deque] = {}
        self.now = -1
        self.clock = 0
        self.mins: list[int] = []  # smallest prefixes of blocks dealt, rising, and the numbers of these blocks
        self.times: list[int] = []
        self.last_block = scratch.array(size, np.int64)  # of a symbol's last arrival, 0 before the first
        self.last_min = scratch.array(size, np.uint8)  # the smallest prefix in that block since then

    def put(self, symbol: int, pos: np.ndarray, lcp: np.ndarray) -> None:
        k = symbol * self.n_ranges // self.size
        if k == self.now:
            self.here.setdefault(symbol, deque()).append((pos, lcp))
            return
        if k not in self.spools:
            self.spools[k] = Spool(self.scratch, (np.int64, np.uint8), self.scratch.memory // self.n_ranges)
        self.spools[k].put(pos, lcp)

    def read(self, k: int) -> None:
        """Make a range the one being read."""
        self.now, self.here = k, {}
        if k not in self.spools:
            return
        pos, lcp = self.spools.pop(k).take()
        if self.n_ranges == self.size:
            self.here[k] = deque([(pos, lcp)])
            return
        for symbol, rows in grouped(np.asarray(self.t[pos])):
            self.here[symbol] = deque([(pos[rows], lcp[rows])])

    def next(self, symbol: int) -> tuple[np.ndarray, np.ndarray] | None:
        """The next tuples of a symbol in the range, a block at most."""
        waiting = self.here.get(symbol)
        if not waiting:
            return None
        parts, n = [], 0
        while waiting and n < BLOCK:
            pos, lcp = waiting.popleft()
            if len(pos) > BLOCK - n:
                waiting.appendleft((pos[BLOCK - n :], lcp[BLOCK - n :]))
                pos, lcp = pos[: BLOCK - n], lcp[: BLOCK - n]
            parts.append((np.asarray(pos), np.asarray(lcp)))
            n += len(pos)
        return parts[0] if len(parts) == 1 else tuple(np.concatenate(x) for x in zip(*parts))

    def deal(self, pos: np.ndarray, lcp: np.ndarray, right: np.ndarray) -> None:
        """Put the predecessors, of the pass's type, of a block of tuples into their queues."""
        self.clock += 1
        keep = np.flatnonzero(pos > 0)
        keep = keep[right[pos[keep] - 1] == self.down]
        if len(keep):
            symbols = np.asarray(self.t[pos[keep] - 1])
            order = np.argsort(symbols, kind="stable")
            at, symbols = keep[order], symbols[order]
            first = np.append(0, np.flatnonzero(symbols[1:] != symbols[:-1]) + 1)
            begin = np.append(0, at[:-1] + 1)
            begin[first] = 0
            ends = np.append(first[1:], len(at))
            least = range_minima(lcp, np.append(begin, at[ends - 1] + 1), np.append(at, np.full(len(first), len(lcp) - 1)))
            least, tails = least[: len(at)], least[len(at) :]
            found = pos[at] - 1
            values = symbols[first].tolist()
            for symbol, a, b, tail in zip(values, first.tolist(), ends.tolist(), tails.tolist()):
                mine = np.minimum(least[a:b] + np.uint8(1), np.uint8(self.cap))
                since = self.since(symbol)
                mine[0] = 0 if since is None else min(int(least[a]) + 1, since + 1, self.cap)
                self.last_block[symbol], self.last_min[symbol] = self.clock, tail
                self.put(symbol, found[a:b], mine)
        low = int(lcp.min())
        while self.mins and self.mins[-1] >= low:
            self.mins.pop(), self.times.pop()
        self.mins.append(low), self.times.append(self.clock)

    def since(self, symbol: int) -> int | None:
        """The smallest prefix dealt since the symbol's last arrival; None before the first."""
        block = int(self.last_block[symbol])
        if not block:
            return None
        k = bisect_right(self.times, block)
        least = int(self.last_min[symbol])
        return min(least, self.mins[k]) if k < len(self.times) else least


def range_minima(x: np.ndarray, begin: np.ndarray, last: np.ndarray) -> np.ndarray:
    """The smallest of x[begin..last] for each pair, 255 where there is nothing between; from minima of powers of two."""
    length = last - begin + 1
    some = length > 0
    out = np.full(len(begin), 255, np.uint8)
    begin, last, level = begin[some], last[some], np.frexp(length[some].astype(float))[1] - 1
    table, mine = x, np.empty(len(begin), np.uint8)
    for k in range(int(level.max(initial=-1)) + 1):
        if k:
            half = 1 << (k - 1)
            table = np.minimum(table[:-half], table[half:])
        now = np.flatnonzero(level == k)
        if len(now):
            mine[now] = np.minimum(table[begin[now]], table[last[now] - (1 << k) + 1])
    out[some] = mine
    return out


def grouped(symbols: np.ndarray) -> Iterator[tuple[int, np.ndarray]]:
    """(symbol, where it stands, in order)."""
    order = np.argsort(symbols, kind="stable")
    held = symbols[order]
    cuts = np.flatnonzero(held[1:] != held[:-1]) + 1
    for rows in np.split(order, cuts) if len(order) else ():
        yield int(symbols[rows[0]]), rows


def prefix(t: np.ndarray, a: int, b: int, cap: int) -> int:
    """Symbols that two suffixes share, up to cap."""
    x, y = t[a : a + cap], t[b : b + cap]
    n = min(len(x), len(y))
    differ = np.flatnonzero(x[:n] != y[:n])
    return int(differ[0]) if len(differ) else n


def induce(
    t: np.ndarray, right: np.ndarray, size: int, lms: np.ndarray, lcp: np.ndarray, cap: int, scratch: Scratch, lms_only: bool = False
) -> tuple[np.ndarray, np.ndarray]:
    """All suffixes in the order that the order of the LMS ones implies, with common prefixes; or (lms_only) the LMS
    ones, given in order of position, ordered by their substrings, with prefixes that mean nothing."""
    n = len(t)
    kinds = (np.int64, np.uint8)
    edges, counts = scratch.array(size + 1, np.int64), scratch.array(size + 1, np.int64)
    waiting = Queues(t, size, False, cap, scratch)
    for a in range(0, len(lms), BLOCK):
        part = np.asarray(lms[a : a + BLOCK])
        for symbol, rows in grouped(np.asarray(t[part])):
            edges[symbol + 1] += len(rows)
            if lms_only:
                waiting.put(symbol, part[rows], np.zeros(len(rows), np.uint8))
    np.cumsum(edges, out=edges)

    def starts(symbol: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """The symbol's LMS suffixes in order."""
        if lms_only:
            while (block := waiting.next(symbol)) is not None:
                yield block
        else:
            for a in range(int(edges[symbol]), int(edges[symbol + 1]), BLOCK):
                b = min(a + BLOCK, int(edges[symbol + 1]))
                yield np.asarray(lms[a:b]), np.asarray(lcp[a:b])

    queues = Queues(t, size, False, cap, scratch)
    end = int(t[n - 1])
    queues.put(end, np.array([n - 1]), np.zeros(1, np.uint8))  # it follows the end, the smallest of all
    queues.last_block[end], queues.clock = 1, 1
    left = Spool(scratch, kinds)
    for k in range(queues.n_ranges):
        queues.read(k)
        if lms_only:
            waiting.read(k)
        for symbol in symbols_of(k, size, queues.n_ranges):
            top = -1
            while (block := queues.next(symbol)) is not None:
                left.put(*block)
                counts[symbol + 1] += len(block[0])
                top = int(block[0][-1])
                queues.deal(*block, right)
            for pos, pre in starts(symbol):
                if top != -2:
                    pre = pre.copy()
                    pre[0] = 0 if top < 0 or lms_only else prefix(t, top, int(pos[0]), cap)
                    top = -2
                queues.deal(pos, pre, right)
    left_pos, left_lcp = left.take()
    np.cumsum(counts, out=counts)
    queues = Queues(t, size, True, cap, scratch)
    out = Spool(scratch, kinds)

    def give(pos: np.ndarray, pre: np.ndarray) -> None:
        if lms_only:
            mine = (pos > 0) & right[pos]
            mine[mine] = ~right[pos[mine] - 1]
            pos, pre = pos[mine], pre[mine]
        out.put(pos, pre)

    for k in range(queues.n_ranges - 1, -1, -1):
        queues.read(k)
        for symbol in reversed(symbols_of(k, size, queues.n_ranges)):
            low = -1
            while (block := queues.next(symbol)) is not None:
                give(*block)
                low = int(block[0][-1])
                queues.deal(*block, right)
            a, b = int(counts[symbol]), int(counts[symbol + 1])
            for stop in range(b, a, -BLOCK):
                begin = max(a, stop - BLOCK)
                pos, pre = np.asarray(left_pos[begin:stop])[::-1], np.empty(stop - begin, np.uint8)
                pre[1:] = left_lcp[begin + 1 : stop][::-1]  # in this order a tuple's prefix is its upper neighbour's
                if stop < b:
                    pre[0] = left_lcp[stop]
                else:
                    pre[0] = 0 if low < 0 or lms_only else prefix(t, low, int(pos[0]), cap)
                give(pos, pre)
                queues.deal(pos, pre, right)
    pos, pre = out.take()
    shared = scratch.array(len(pos), np.uint8)
    shared[1:] = pre[::-1][:-1]
    return pos[::-1], shared


def symbols_of(k: int, size: int, n_ranges: int) -> range:
    return range(-(-k * size // n_ranges), -(-(k + 1) * size // n_ranges))


def same_parts(t: np.ndarray, x: np.ndarray, y: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """Whether t[x : x + size] equals t[y : y + size], pair by pair; some pairs at a time."""
    out = np.zeros(len(x), bool)
    for k in np.flatnonzero(sizes > BLOCK).tolist():
        spans = range(0, int(sizes[k]), BLOCK)
        out[k] = all(np.array_equal(t[x[k] + a : x[k] + min(a + BLOCK, sizes[k])], t[y[k] + a : y[k] + min(a + BLOCK, sizes[k])]) for a in spans)
    left = np.flatnonzero(sizes <= BLOCK)
    ends = np.cumsum(sizes[left])
    at = 0
    while at < len(left):
        before = ends[at - 1] if at else 0
        upto = max(at + 1, int(np.searchsorted(ends, before + 2 * BLOCK, side="right")))
        some, stops = left[at:upto], ends[at:upto] - before
        begins = stops - sizes[some]
        inner = np.arange(stops[-1]) - np.repeat(begins, sizes[some])
        same = np.asarray(t[np.repeat(x[some], sizes[some]) + inner]) == np.asarray(t[np.repeat(y[some], sizes[some]) + inner])
        out[some] = np.logical_and.reduceat(same, begins)
        at = upto
    return out


def new_names(t: np.ndarray, ordered: np.ndarray, stops: np.ndarray) -> Iterator[np.ndarray]:
    """Whether each LMS substring (given in order, with where it ends) differs from the one before, block by block.
    The one that ends with the text equals no other."""
    for a in range(0, len(ordered), BLOCK):
        here = slice(max(0, a - 1), a + BLOCK)
        begin, end = np.asarray(ordered[here]), np.asarray(stops[here])
        sizes = end - begin
        test = np.flatnonzero((sizes[1:] == sizes[:-1]) & (end[1:] != len(t)) & (end[:-1] != len(t)))
        fresh = np.ones(len(begin) - 1, bool)
        fresh[test] = ~same_parts(t, begin[1:][test], begin[:-1][test], sizes[1:][test])
        yield fresh if a else np.append(True, fresh)


def by_doubling(names: np.ndarray, cap: int) -> np.ndarray:
    """Order of the suffixes of a string, exact for what they share within cap symbols, by ranks of doubled length."""
    n = len(names)
    rank, step = names.astype(np.int64) + 1, 1
    while True:
        second = np.zeros(n, np.int64)
        second[: n - step] = rank[step:] if step < n else rank[:0]
        key = rank * (n + 2) + second
        order = np.argsort(key)
        fresh = np.append(True, key[order][1:] != key[order][:-1])
        rank = np.empty(n, np.int64)
        rank[order] = np.cumsum(fresh)
        step *= 2
        if fresh.all() or step >= min(n, cap + 1):
            return order


def common_prefixes(t: np.ndarray, a: np.ndarray, b: np.ndarray, cap: int) -> np.ndarray:
    """Symbols that the suffixes at a and at b share, pair by pair, up to cap."""
    out = np.zeros(len(a), np.uint8)
    for s in range(0, len(a), BLOCK):
        x, y = np.asarray(a[s : s + BLOCK]), np.asarray(b[s : s + BLOCK])
        got = np.zeros(len(x), np.int64)
        live = np.arange(len(x))
        for k in range(cap):
            live = live[np.maximum(x[live], y[live]) + k < len(t)]
            live = live[np.asarray(t[x[live] + k]) == np.asarray(t[y[live] + k])]
            if not len(live):
                break
            got[live] = k + 1
        out[s : s + BLOCK] = got
    return out


def sort_suffixes(t: np.ndarray, size: int, cap: int, scratch: Scratch) -> tuple[np.ndarray, np.ndarray]:
    """Positions of the suffixes of t (symbols 0..size-1) in order, and what each shares with the one before, up to
    cap; a suffix that is a prefix of another comes first."""
    right = right_types(t, scratch)
    found = Spool(scratch, (np.int64,))
    for a in range(0, len(t), BLOCK):
        part = np.asarray(right[max(0, a - 1) : a + BLOCK])
        found.put(np.flatnonzero(part[1:] & ~part[:-1]) + max(0, a - 1) + 1)
    (lms,) = found.take()
    m = len(lms)
    if m < 2:
        return induce(t, right, size, lms, np.zeros(m, np.uint8), cap, scratch)
    guess, _ = induce(t, right, size, lms, np.zeros(m, np.uint8), cap, scratch, lms_only=True)
    number = _numbers(lms, guess, len(t), scratch)
    names, stops, n_names = scratch.array(m, np.int64), scratch.array(m, np.int64), -1
    for a in range(0, m, BLOCK):
        k = np.asarray(number[a : a + BLOCK])
        stops[a : a + BLOCK] = np.where(k + 1 < m, np.asarray(lms[np.minimum(k + 1, m - 1)]) + 1, len(t))  # to the next LMS position, that included
    at = 0
    for fresh in new_names(t, guess, stops):
        part = n_names + np.cumsum(fresh)
        names[np.asarray(number[at : at + len(part)])] = part
        n_names = int(part[-1])
        at += len(part)
    n_names += 1
    if n_names == m:
        order, shared = number, None
    elif m * 16 <= scratch.memory:
        order = by_doubling(np.asarray(names), cap // 2 + 1)
        shared = common_prefixes(names, order[1:], order[:-1], cap // 2 + 1)
    else:
        order, shared = sort_suffixes(names, n_names, cap // 2 + 1, scratch)
        shared = shared[1:]
    sorted_lms, lcp = scratch.array(m, np.int64), scratch.array(m, np.uint8)
    for a in range(0, m, BLOCK):
        k = np.asarray(order[a : a + BLOCK])
        sorted_lms[a : a + BLOCK] = lms[k]
        j = np.asarray(order[max(0, a - 1) : a + BLOCK])
        up, low = j[1:], j[:-1]
        same = np.zeros(len(up), np.int64) if shared is None else np.asarray(shared[max(0, a - 1) : max(0, a - 1) + len(up)]).astype(np.int64)
        same = np.minimum(same, m - 1 - np.maximum(up, low))  # the last substring of the text equals no other
        away = np.asarray(lms[up + same]) - np.asarray(lms[up])
        rest = common_prefixes(t, lms[up + same], lms[low + same], cap)
        lcp[max(1, a) : max(1, a) + len(up)] = np.minimum(away + rest, cap)
    return induce(t, right, size, sorted_lms, lcp, cap, scratch)


def _numbers(lms: np.ndarray, guess: np.ndarray, n: int, scratch: Scratch) -> np.ndarray:
    """Which LMS suffix, by position, stands at each place of the guess: from a table if that fits, else by search."""
    if n * 4 <= scratch.memory:
        table = np.empty(n, np.int32)
        table[lms] = np.arange(len(lms), dtype=np.int32)
        return table[guess].astype(np.int64)
    out = scratch.array(len(guess), np.int64)
    for a in range(0, len(guess), BLOCK):
        out[a : a + BLOCK] = np.searchsorted(lms, np.asarray(guess[a : a + BLOCK]))
    return out


def suffix_array(t: np.ndarray, size: int, cap: int = 64, memory: int = 64 << 20) -> tuple[np.ndarray, np.ndarray]:
    """sort_suffixes with scratch files of its own; the results are copied out of them."""
    with tempfile.TemporaryDirectory(prefix="induced-") as folder:
        order, lcp = sort_suffixes(t, size, cap, Scratch(folder, memory)) if len(t) else (np.zeros(0, np.int64), np.zeros(0, np.uint8))
        return np.array(order), np.array(lcp)
