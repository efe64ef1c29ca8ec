"""Local sweeps over the points of one tile, with counters of what they do.

Points come as numpy arrays in the canonical order: by key, and at equal keys starts of the counted side,
starts of probes, ends of probes, ends of the counted side. A kernel never sees more than a tile.
"""

from __future__ import annotations

import heapq
from collections.abc import Callable, Iterator
from dataclasses import dataclass, fields

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

S_START, R_START, R_END, S_END = range(4)


@dataclass
class Counters:
    """points: stops of the sweep; pairs: pairs made; init: counts taken at probe starts; updates: additions to
    open counters; flushes: buffers worked off; peak_r, peak_s: most intervals open."""

    points: int = 0
    pairs: int = 0
    init: int = 0
    updates: int = 0
    flushes: int = 0
    peak_r: int = 0
    peak_s: int = 0

    def row(self) -> tuple[int, ...]:
        return tuple(int(getattr(self, f.name)) for f in fields(self))


class PlainSet:
    """Open intervals in a hash set; a scan goes through the set."""

    def __init__(self, capacity: int = 0):
        self.held: set[int] = set()

    def add(self, x: int) -> None:
        self.held.add(x)

    def drop(self, x: int) -> None:
        self.held.discard(x)

    def scan(self) -> np.ndarray:
        return np.fromiter(self.held, np.int64, len(self.held))

    def __len__(self) -> int:
        return len(self.held)


class GaplessSet:
    """Open intervals in a dense array: a dropped one's place is taken by the last, so a scan is one slice."""

    def __init__(self, capacity: int = 16):
        self.values, self.place, self.size = np.empty(max(16, capacity), np.int64), {}, 0

    def add(self, x: int) -> None:
        if self.size == len(self.values):
            self.values = np.concatenate([self.values, np.empty_like(self.values)])
        self.values[self.size], self.place[x] = x, self.size
        self.size += 1

    def drop(self, x: int) -> None:
        at = self.place.pop(x, None)
        if at is None:
            return
        self.size -= 1
        last = int(self.values[self.size])
        if last != x:
            self.values[at], self.place[last] = last, at

    def scan(self) -> np.ndarray:
        return self.values[: self.size]

    def __len__(self) -> int:
        return self.size


SETS = {"hash": PlainSet, "gapless": GaplessSet}
#: Pairs in a block; the memory of a sweep is bounded by it, however many pairs there are.
BLOCK = 1 << 18


def canonical(key: np.ndarray, kind: np.ndarray) -> np.ndarray:
    """Positions of the points in canonical order."""
    return np.lexsort((kind, key))


def pair_sweep(kind: np.ndarray, who: np.ndarray, active_set: str = "hash", lazy: bool = False, buffer_cap: int = 1024, counters: Counters | None = None) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Blocks of overlapping (r, s) positions. With ``lazy``, starts of one side in a row share one scan of the other side's set."""
    c = counters if counters is not None else Counters()
    open_r, open_s = SETS[active_set](), SETS[active_set]()
    waiting: list[int] = []
    waiting_side = R_START

    def meet() -> Iterator[tuple[np.ndarray, np.ndarray]]:
        nonlocal waiting
        if waiting:
            c.flushes += lazy
            own, other = np.array(waiting, np.int64), (open_s if waiting_side == R_START else open_r).scan().copy()
            waiting = []
            if len(other):
                c.pairs += len(own) * len(other)
                wide = min(len(other), BLOCK)
                for i in range(0, len(own), BLOCK // wide):
                    part = own[i : i + BLOCK // wide]
                    for j in range(0, len(other), wide):
                        a, b = np.repeat(part, len(other[j : j + wide])), np.tile(other[j : j + wide], len(part))
                        yield (a, b) if waiting_side == R_START else (b, a)

    for k, x in zip(kind.tolist(), who.tolist(), strict=True):
        c.points += 1
        if k in (R_START, S_START):
            if waiting and (waiting_side != k or len(waiting) >= buffer_cap):
                yield from meet()
            waiting_side = k
            waiting.append(x)
            (open_r if k == R_START else open_s).add(x)
            if not lazy:
                yield from meet()
            c.peak_r, c.peak_s = max(c.peak_r, len(open_r)), max(c.peak_s, len(open_s))
        else:
            yield from meet()
            (open_r if k == R_END else open_s).drop(x)
    yield from meet()


def forward_scan(r_start: np.ndarray, r_end: np.ndarray, s_start: np.ndarray, s_end: np.ndarray, counters: Counters | None = None) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Overlapping positions without active sets: each interval takes the run of the other side's later starts before its end."""
    r_order, s_order = np.argsort(r_start, kind="stable"), np.argsort(s_start, kind="stable")
    rs, ss = r_start[r_order], s_start[s_order]
    for own, other, own_start, own_end, turned in ((r_order, s_order, rs, r_end[r_order], False), (s_order, r_order, ss, s_end[s_order], True)):
        others = rs if turned else ss
        low = np.searchsorted(others, own_start, "right" if turned else "left")
        high = np.maximum(low, np.searchsorted(others, own_end, "left"))
        width = high - low
        upto, a = np.cumsum(width), 0
        while a < len(own):
            # as many intervals as have a block of pairs together; one with more of them in pieces
            b = max(a + 1, int(np.searchsorted(upto, (upto[a - 1] if a else 0) + BLOCK, "right")))
            for c in range(0, int(width[a]) if b == a + 1 else 1, BLOCK):
                n = np.minimum(width[a:b] - c, BLOCK) if b == a + 1 else width[a:b]
                if n.sum():
                    x = np.repeat(own[a:b], n)
                    y = other[np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + np.repeat(low[a:b] + c, n)]
                    if counters is not None:
                        counters.pairs += len(x)
                    yield (y, x) if turned else (x, y)
            a = b


def open_set(kind: np.ndarray, who: np.ndarray, n: int, already: np.ndarray, carried: int = 0, lazy: bool = False, buffer_cap: int | None = None, counters: Counters | None = None, open_s: PlainSet | None = None) -> np.ndarray:
    """What each of n probes counts in this tile.

    A probe that starts here begins with the number of counted intervals open; one open ``already`` begins
    at zero. Each start of the counted side adds one to all open probes; with ``lazy``, starts in a row are added as one number.
    Only the size of the counted side's open set matters, so it is a number, unless a set ``open_s`` is given: then the open
    intervals are members of it (``who`` names them; those ``carried`` in have no name and stay a number).
    """
    c = counters if counters is not None else Counters()
    counts, held, size, waiting = np.zeros(n, np.int64), GaplessSet(n), carried, 0
    for x in already.tolist():
        held.add(x)

    def flush() -> None:
        nonlocal waiting
        if waiting:
            c.flushes += 1
            if len(held):
                counts[held.scan()] += waiting
                c.updates += len(held)
            waiting = 0

    for k, x in zip(kind.tolist(), who.tolist(), strict=True):
        c.points += 1
        if k == S_START:
            if open_s is None:
                size += 1
            else:
                open_s.add(x)
                size = carried + len(open_s)
            c.peak_s = max(c.peak_s, size)
            if lazy:
                waiting += 1
                if buffer_cap and waiting >= buffer_cap:
                    flush()
            elif len(held):
                counts[held.scan()] += 1
                c.updates += len(held)
            continue
        flush()
        if k == R_START:
            counts[x] += size
            c.init += size
            held.add(x)
            c.peak_r = max(c.peak_r, len(held))
        elif k == R_END:
            held.drop(x)
        elif open_s is None:
            size -= 1
        else:
            known = len(open_s)
            open_s.drop(x)
            carried -= known == len(open_s)
            size = carried + len(open_s)
    flush()
    return counts


def open_set_blocks(s_start: np.ndarray, s_end: np.ndarray, low: np.ndarray, high: np.ndarray, starts: np.ndarray, ends: np.ndarray, carried: int = 0, lazy: bool = False, buffer_cap: int | None = None, counters: Counters | None = None, block: int = 1 << 20, times: np.ndarray | None = None) -> np.ndarray:
    """What ``open_set`` counts, without a step a point: the additions are made in blocks of about ``block``.

    ``s_start`` and ``s_end`` are the tile's sorted counted points; of a probe ``starts`` and ``ends`` say which of its points
    lie here. Each start of the counted side (with ``lazy``: each run of starts that no other point parts, in pieces of ``buffer_cap``)
    adds to every probe open then, one addition a pair, as in the sweep; only the order of the additions differs. Equal starts add
    their number at once, and a probe may stand for equal ones (``times``, one by default); the counters count each.
    """
    c = counters if counters is not None else Counters()
    times = np.ones(len(low), np.int64) if times is None else times
    counts = np.zeros(len(low), np.int64)
    open_at = lambda x: carried + np.searchsorted(s_start, x, "right") - np.searchsorted(s_end, x, "left")
    counts[starts] = open_at(low[starts])
    c.points += len(s_start) + len(s_end) + int(times[starts].sum()) + int(times[ends].sum())
    c.init += int((counts * times).sum())
    if len(s_start):
        c.peak_s = max(c.peak_s, int((carried + np.arange(1, len(s_start) + 1) - np.searchsorted(s_end, s_start, "left")).max()))
    if len(low):
        come, go = np.argsort(low[starts]), np.argsort(high[ends])
        begun, gone = low[starts][come], high[ends][go]
        left = np.append(0, np.cumsum(times[ends][go]))
        held = int(times[~starts].sum())
        c.peak_r = max(c.peak_r, held, int((held + np.cumsum(times[starts][come]) - left[np.searchsorted(gone, begun, "left")]).max(initial=0)))
    heads = np.flatnonzero(np.append(True, s_start[1:] != s_start[:-1])) if len(s_start) else np.zeros(0, np.int64)
    weight = np.diff(np.append(heads, len(s_start)))
    if lazy and len(s_start):
        # a run ends before the next end of the counted side and before any point of a probe
        stops = np.sort(np.concatenate([s_end, low[starts], high[ends]]))
        place = np.searchsorted(stops, s_start, "left")
        new, each = np.concatenate([[True], place[1:] != place[:-1]]), np.arange(len(s_start))
        if buffer_cap:
            first = np.maximum.accumulate(np.where(new, each, 0))
            new |= (each - first) % buffer_cap == 0
        heads = np.flatnonzero(new)
        weight = np.diff(np.append(heads, len(s_start)))
        c.flushes += len(heads)
    at = s_start[heads] if len(s_start) else s_start
    # heads after a probe's start and before its end
    first = np.where(starts, np.searchsorted(at, low, "right"), 0)
    last = np.where(ends, np.searchsorted(at, high, "left"), len(at))
    width = np.maximum(0, last - first)
    upto = np.cumsum(width)
    # an addition is one of a run if starts in a row are added at once, else one of a start
    below = np.append(0, np.cumsum(np.ones(len(at), np.int64) if lazy else weight))
    c.updates += int(((below[np.maximum(first, last)] - below[first]) * times).sum())
    i = 0
    while i < len(width):
        j = max(i + 1, int(np.searchsorted(upto, (upto[i - 1] if i else 0) + block, "right")))
        for a in range(0, int(width[i]) if j == i + 1 else 1, block):
            own = np.minimum(width[i:j] - a, block) if j == i + 1 else width[i:j]
            who = np.repeat(np.arange(j - i), own)
            which = np.arange(own.sum()) - np.repeat(np.cumsum(own) - own, own) + np.repeat(first[i:j] + a, own)
            counts[i:j] += np.bincount(who, weight[which], minlength=j - i).astype(np.int64)
        i = j
    return counts


def flow(kind: np.ndarray, who: np.ndarray, counters: Counters | None = None) -> dict[int, int]:
    """Counts by two running numbers, open and ever opened, and one stored number an open probe."""
    c = counters if counters is not None else Counters()
    open_, opened, stored, out = 0, 0, {}, {}
    for k, x in zip(kind.tolist(), who.tolist(), strict=True):
        c.points += 1
        if k == S_START:
            open_ += 1
            opened += 1
            c.peak_s = max(c.peak_s, open_)
        elif k == S_END:
            open_ -= 1
        elif k == R_START:
            stored[x] = open_ - opened
            c.init += open_
            c.peak_r = max(c.peak_r, len(stored))
        else:
            out[x] = stored.pop(x) + opened
    return out


def ranked(values: pa.ChunkedArray, agg: str) -> tuple[np.ndarray, Callable[[np.ndarray], pa.Array]]:
    """The place of each value in the order that ends with the best, and the way back from places; -1 is no value."""
    values = values.combine_chunks()
    order = pc.sort_indices(values, sort_keys=[("", "descending" if agg == "min" else "ascending")]).to_numpy().astype(np.int64)
    rank = np.empty(len(order), np.int64)
    rank[order] = np.arange(len(order))
    back = np.append(order, 0)
    return rank, lambda places: values.take(pa.array(back[places], mask=places < 0))


def doubled(values: np.ndarray) -> Iterator[np.ndarray]:
    """Of all runs of 1, 2, 4, 8 ... values the largest."""
    width = 1
    while len(values):
        yield values
        values, width = np.maximum(values[:-width], values[width:]), 2 * width


def painted(low: np.ndarray, high: np.ndarray, rank: np.ndarray, n: int) -> np.ndarray:
    """For each of n places the largest rank of the ranges [low, high) that hold it, -1 if there is none."""
    level = np.frexp(high - low)[1] - 1
    now = np.full(n, -1, np.int64)
    for k in range(int(level.max(initial=0)), -1, -1):
        at = np.flatnonzero((level == k) & (high > low))
        np.maximum.at(now, low[at], rank[at])
        np.maximum.at(now, high[at] - (1 << k), rank[at])
        if k:  # a run is its two halves
            half, wide = 1 << (k - 1), now
            now = wide.copy()
            now[half:] = np.maximum(now[half:], wide[: n - half])
    return now


def best_overlaps(r0: np.ndarray, r1: np.ndarray, s0: np.ndarray, s1: np.ndarray, rank: np.ndarray) -> np.ndarray:
    """The largest rank among the counted intervals that overlap each probe, -1 if there is none.

    They start within the probe (a largest of a run of starts) or hold its start (ranges painted over the probes' starts).
    """
    order = np.argsort(s0, kind="stable")
    first, last = np.searchsorted(s0[order], r0, "right"), np.searchsorted(s0[order], r1, "left")
    out, level = np.full(len(r0), -1, np.int64), np.frexp(np.maximum(last - first, 0))[1] - 1
    for k, runs in enumerate(doubled(rank[order])):
        at = np.flatnonzero(level == k)
        out[at] = np.maximum(runs[first[at]], runs[last[at] - (1 << k)])
    stops = np.unique(r0)
    held = painted(np.searchsorted(stops, s0, "left"), np.searchsorted(stops, s1, "left"), rank, len(stops))
    return np.maximum(out, held[np.searchsorted(stops, r0)]) if len(r0) else out


def merged(first: np.ndarray, second: np.ndarray) -> np.ndarray:
    """Two ascending arrays as one, without sorting."""
    return np.fromiter(heapq.merge(first.tolist(), second.tolist()), np.int64, len(first) + len(second))
