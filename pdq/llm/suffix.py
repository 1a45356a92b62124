"""Suffix sorting by external induction, with common-prefix values.

Suffixes that are smaller than their successor and follow a larger one (the leftmost small ones) are sorted first: their blocks are sorted by an induction from
their first runs, named by the common prefixes that the induction carries, and the string of names is sorted in turn: by doubling if it fits the memory (or wouldn't
shrink), else written in two characters of a smaller alphabet for each name and sorted the same way (recursion). Its common prefixes, counted in names, give those of the seeds. From
them, one sweep up through the characters induces all large suffixes and one down all small ones. Between sweeps, suffix tuples (position, common prefix with the suffix before)
wait in priority queues whose key is (character, arrival): one first-in-first-out queue for each character, in blocks that go
to disk when all of them together outgrow the memory they may use. A tuple's common prefix follows from the range minimum over those of the suffixes
scanned since the queue's last arrival. Common prefixes are counted up to a limit.

Work is done a block of tuples at a time, never a tuple.
"""

from __future__ import annotations

import math
import os
from collections.abc import Callable, Iterator

import numpy as np

BLOCK = 1 << 16
#: Bytes that a name takes while a string of names is sorted in memory.
NAME_BYTES = 48
#: More names than these are written as two characters.
CHARACTERS = 1 << 10


class Queues:
    """First-in-first-out queues of tuples by character, on disk beyond the given bytes."""

    def __init__(self, folder: str, memory: int):
        self.folder, self.memory, self.used, self.files = folder, memory, 0, 0
        self.parts: dict[int, list] = {}
        self.size: dict[int, int] = {}

    def push(self, char: int, pos: np.ndarray, lcp: np.ndarray) -> None:
        self.parts.setdefault(char, []).append((pos, lcp))
        n = pos.nbytes + lcp.nbytes
        self.size[char] = self.size.get(char, 0) + n
        self.used += n
        while self.used > self.memory:
            self._spill(max(self.size, key=self.size.get))

    def _spill(self, char: int) -> None:
        held = [p for p in self.parts[char] if not isinstance(p, str)]
        path = os.path.join(self.folder, f"{id(self)}-{self.files}.npz")
        self.files += 1
        np.savez(path, pos=np.concatenate([p for p, _ in held]), lcp=np.concatenate([x for _, x in held]))
        self.parts[char] = [p for p in self.parts[char] if isinstance(p, str)] + [path]
        self.used -= self.size.pop(char)

    def pop(self, char: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """The tuples of a queue in order, and frees it; more may be pushed meanwhile and follow."""
        while self.parts.get(char):
            parts = self.parts.pop(char)
            self.used -= self.size.pop(char, 0)
            for part in _joined(parts):
                yield from _blocks(*part)

    def peek(self, char: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """The tuples of a queue, its last part first."""
        yield from _joined(self.parts.get(char, []))[::-1]


class _Stored:
    """A part on disk that is read when it is unpacked, and then goes."""

    def __init__(self, path: str):
        self.path = path

    def __iter__(self):
        with np.load(self.path) as f:
            held = f["pos"], f["lcp"]
        os.unlink(self.path)
        return iter(held)


def _joined(parts: list) -> list:
    """The parts in order, those in memory joined where they meet."""
    out, held = [], []
    for part in [*parts, None]:
        if isinstance(part, tuple):
            held.append(part)
            continue
        if held:
            out.append(held[0] if len(held) == 1 else (np.concatenate([p for p, _ in held]), np.concatenate([x for _, x in held])))
            held = []
        if part is not None:
            out.append(_Stored(part))
    return out


def _blocks(pos, lcp):
    for a in range(0, len(pos), BLOCK):
        yield pos[a : a + BLOCK], lcp[a : a + BLOCK]


class Minima:
    """Range minima over a block."""

    def __init__(self, v: np.ndarray):
        self.levels = [v]
        w = 1
        while 2 * w <= len(v):
            last = self.levels[-1]
            self.levels.append(np.minimum(last[: len(last) - w], last[w:]))
            w *= 2

    def over(self, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
        """Minimum of v[lo:hi], hi > lo."""
        n = hi - lo
        level = np.frexp(n.astype(np.float64))[1] - 1
        out = np.empty(len(n), self.levels[0].dtype)
        for k in np.unique(level):
            at = level == k
            t = self.levels[k]
            out[at] = np.minimum(t[lo[at]], t[hi[at] - (1 << int(k))])
        return out


class Induction:
    """text: small positive integers (uint16), `limit` the most that a common prefix counts."""

    def __init__(self, text: np.ndarray, folder: str, memory: int = 256 << 20, limit: int = 255):
        self.n, self.limit, self.folder, self.memory = len(text), limit, folder, memory
        if text.nbytes > memory // 4:  # the text itself lies on disk, and its pages come and go
            held = np.memmap(os.path.join(folder, f"{id(self)}.text"), np.uint16, "w+", shape=(self.n + 1,))
        else:
            held = np.empty(self.n + 1, np.uint16)
        held[: self.n], held[self.n] = text, 0
        self.text = held
        self.turns = np.flatnonzero(held[1:] != held[:-1])  # last place of each run of one character
        run = np.diff(self.turns, prepend=-1)
        self.small = np.ones(self.n + 1, bool)
        self.small[: self.n] = np.repeat(held[self.turns] < held[self.turns + 1], run)
        first = np.flatnonzero(self.small[1:] & ~self.small[:-1]) + 1
        self.seeds = first  # the last is the end mark, the smallest suffix
        self.chars = np.unique(held)

    def _run(self, pos: int) -> int:
        return int(self.turns[np.searchsorted(self.turns, pos)] - pos + 1) if pos < self.n else 1

    def _push(self, queues: Queues, gap: np.ndarray, pos, lcp, wanted) -> None:
        """Sends on what a scanned block induces. gap: for each character, the least common prefix since its last arrival (0 before the first)."""
        least = Minima(lcp)
        at = np.flatnonzero(wanted)
        prev = pos[at] - 1
        char = self.text[prev].astype(np.int64)
        order = np.argsort(char, kind="stable")
        at, prev, char = at[order], prev[order], char[order]
        begin = np.flatnonzero(np.diff(char, prepend=-1))
        since = np.empty(len(at), np.int64)
        since[1:] = at[:-1] + 1
        since[begin] = 0
        low = least.over(since, at + 1).astype(np.int64)
        fresh = gap[char[begin]] < 0
        low[begin] = np.minimum(low[begin], gap[char[begin]])
        out = np.minimum(low + 1, self.limit)
        out[begin[fresh]] = 0
        end = np.append(begin[1:], len(at))
        whole = int(lcp.min())
        np.minimum(gap, np.where(gap < 0, gap, whole), out=gap)
        last = at[end - 1] + 1
        after = np.full(len(begin), self.limit, np.int64)
        inside = last < len(lcp)
        if inside.any():
            after[inside] = least.over(last[inside], np.full(inside.sum(), len(lcp)))
        gap[char[begin]] = after
        for a, b in zip(begin, end, strict=True):
            queues.push(int(char[a]), prev[a:b], out[a:b].astype(np.uint16))

    def _sweeps(self, seeds: np.ndarray, seed_lcp: np.ndarray) -> Iterator[tuple[int, np.ndarray, np.ndarray, bool]]:
        """From sorted seeds, all suffixes from the largest to the smallest: (character, positions, common prefix with the suffix before in this order, small)."""
        top = int(self.chars[-1]) + 1
        text, small = self.text, self.small
        # up: large suffixes
        waiting, large = Queues(self.folder, self.memory // 2), Queues(self.folder, self.memory // 2)
        gap = np.full(top, -1, np.int64)
        cut = np.searchsorted(text[seeds], np.arange(top + 1))
        for c in self.chars.tolist():
            before = None
            for pos, lcp in waiting.pop(c):
                large.push(c, pos, lcp)
                before = pos[-1]
                self._induce(waiting, gap, pos, lcp, (pos > 0) & ~small[pos - 1])
            for pos, lcp in _blocks(seeds[cut[c] : cut[c + 1]], seed_lcp[cut[c] : cut[c + 1]]):
                lcp = lcp.copy()
                if before is not None:
                    lcp[0] = min(self._run(int(before)), self._run(int(pos[0])), self.limit)
                    before = None
                self._induce(waiting, gap, pos, lcp, pos > 0)
        # down: small suffixes
        waiting = Queues(self.folder, self.memory // 2)
        gap = np.full(top, -1, np.int64)
        for c in self.chars.tolist()[::-1]:
            before = None
            if c == 0:
                yield 0, np.array([self.n]), np.zeros(1, np.uint16), True
                break
            for pos, lcp in waiting.pop(c):
                before = pos[-1]
                yield c, pos, lcp, True
                self._induce(waiting, gap, pos, lcp, (pos > 0) & small[pos - 1])
            carried = None
            for pos, lcp in large.peek(c):
                flipped = lcp[::-1]  # with the next smaller one; one place on is with the next larger
                mine = np.empty_like(flipped)
                mine[1:] = flipped[:-1]
                mine[0] = carried if carried is not None else min(self._run(int(before)), self._run(int(pos[-1])), self.limit) if before is not None else 0
                carried = flipped[-1]
                pos = pos[::-1]
                for p, x in _blocks(pos, mine):
                    yield c, p, x, False
                    self._induce(waiting, gap, p, x, (p > 0) & small[p - 1])

    def _induce(self, queues, gap, pos, lcp, wanted) -> None:
        if wanted.any():
            self._push(queues, gap, pos, lcp, wanted)
        else:
            np.minimum(gap, np.where(gap < 0, gap, int(lcp.min())), out=gap)

    def _runs(self, pos: np.ndarray) -> np.ndarray:
        """Length of the run of one character from each place on."""
        last = self.turns[np.minimum(np.searchsorted(self.turns, pos), len(self.turns) - 1)] if len(self.turns) else pos
        return np.where(pos < self.n, last - pos + 1, 1)

    def _sorted_seeds(self) -> tuple[np.ndarray, np.ndarray]:
        """Leftmost small suffixes in order, and the common prefix of each with the one before."""
        seeds, limit = self.seeds, self.limit
        if len(seeds) < 2:
            return seeds, np.zeros(len(seeds), np.uint16)
        run = np.minimum(self._runs(seeds), limit)
        by = np.lexsort((-run, self.text[seeds]))  # something larger follows a seed's run, so the longer is smaller
        char, here = self.text[seeds[by]], run[by]
        lcp = np.zeros(len(by), np.uint16)
        lcp[1:] = np.where(char[1:] == char[:-1], np.minimum(here[1:], here[:-1]), 0)
        nth = np.zeros(self.n + 1, np.int32)  # which seed begins at a place, from 1
        nth[seeds] = np.arange(1, len(seeds) + 1)
        sweeps = ((nth[pos], lcp) for _, pos, lcp, _ in self._sweeps(seeds[by], lcp))
        order, lcp = _thinned(sweeps, lambda nth: nth > 0, limit)
        del nth, by, char, here
        # blocks, from a seed to the end of the next one's run, that are equal get one name
        order -= 1
        size = np.diff(seeds, append=self.n)[order]
        reach = np.minimum(size + np.append(run[1:], 0)[order], limit)
        fresh = np.ones(len(order), bool)
        fresh[1:] = (size[1:] != size[:-1]) | (lcp[1:] < np.maximum(reach[1:], reach[:-1]))
        if fresh.all():
            return seeds[order], lcp
        name = np.empty(len(order), np.int64)
        name[order] = np.cumsum(fresh)
        apart = Minima(np.append(np.uint16(0), lcp[fresh]))  # common prefix of each name's block with that of the name before
        order, equal = self._by_names(name)
        # equal names stand for their characters, the first different ones for their blocks' common prefix
        a, b, k = order[:-1], order[1:], equal[1:].astype(np.int64)
        out = np.zeros(len(order), np.int64)
        out[1:] = seeds[a + k] - seeds[a]
        open_ = np.flatnonzero(out[1:] < limit)
        out[open_ + 1] += apart.over(name[(a + k)[open_]] + 1, name[(b + k)[open_]] + 1)
        return seeds[order], np.minimum(out, limit).astype(np.uint16)

    def _by_names(self, name: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Order of the suffixes of a string of names, and how many names each has in common with the one before, as far as the limit goes: a name stands for two characters at least."""
        most, names = self.limit // 2 + 1, int(name.max())
        wide = 1 if names <= CHARACTERS else 2
        base = names if wide == 1 else math.isqrt(names - 1) + 1
        if NAME_BYTES * len(name) <= self.memory or 4 * wide * len(name) > 3 * self.n or max(base, wide * most) > 60_000:
            return _doubled(name, most)
        text = np.empty((len(name), wide), np.uint16)  # a name as characters of its own
        text[:, -1] = (name - 1) % base + 1
        text[:, 0] = (name - 1) // base + 1 if wide == 2 else text[:, 0]
        inner = Induction(text.ravel(), self.folder, self.memory, wide * most)
        del text
        order, lcp = _thinned(inner.descending(), lambda pos: (pos < inner.n) & (pos % wide == 0), inner.limit)
        return order // wide, lcp // wide

    def descending(self) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """All suffixes from the largest to the smallest: positions, and the common prefix with the one before in this order."""
        for _, pos, lcp, _ in self._sweeps(*self._sorted_seeds()):
            yield pos, lcp


def _thinned(pieces: Iterator[tuple[np.ndarray, np.ndarray]], wanted: Callable[[np.ndarray], np.ndarray], limit: int) -> tuple[np.ndarray, np.ndarray]:
    """Of descending suffixes those wanted, ascending, and the common prefix of each with the one before."""
    order, low, since = [], [], limit
    for pos, lcp in pieces:
        at = np.flatnonzero(wanted(pos))
        if not len(at):
            since = min(since, int(lcp.min()))
            continue
        least = np.minimum.reduceat(lcp[: at[-1] + 1], np.append(0, at[:-1] + 1))
        least[0] = min(least[0], since)
        since = int(lcp[at[-1] + 1 :].min(initial=limit))
        order.append(pos[at])
        low.append(least)
    order, low = np.concatenate(order)[::-1].astype(np.int64), np.concatenate(low)
    out = np.zeros(len(order), np.uint16)
    out[1:] = low[1:][::-1]
    return order, out


def _doubled(name: np.ndarray, most: int) -> tuple[np.ndarray, np.ndarray]:
    """Order of the suffixes of a string in memory by doubling, and their common prefixes up to `most` by comparison."""
    rank, w = name, 1
    while True:
        after = np.zeros(len(rank), np.int64)
        after[:-w] = rank[w:]
        key = rank * (int(rank.max()) + 1) + after
        order = np.argsort(key)
        fresh = np.ones(len(rank), bool)
        fresh[1:] = key[order[1:]] != key[order[:-1]]
        rank = np.empty_like(rank)
        rank[order] = np.cumsum(fresh)
        w *= 2
        if fresh.all() or w >= most or w >= len(rank):
            break
    out = np.zeros(len(name), np.uint16)
    live = np.arange(1, len(name))
    for k in range(most):
        a, b = order[live - 1] + k, order[live] + k
        ok = (a < len(name)) & (b < len(name))
        live, a, b = live[ok], a[ok], b[ok]
        live = live[name[a] == name[b]]
        if not len(live):
            break
        out[live] = k + 1
    return order, out
