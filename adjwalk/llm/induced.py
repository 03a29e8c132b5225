"""External induced sorting of a set of strings: suffix array with longest-common-prefix values.

One task sorts one shard. Suffixes sit in a bucket priority queue, one first-in-first-out queue
per leading symbol: entries are tuples (suffix, place of the suffix that induced it), they enter
in rising order of that place, so the front of the lowest bucket is always the least suffix.
Queues, the text and the output keep at most `memory` bytes resident and go to scratch files
beyond that; the scratch files belong to the task and go with it. Common-prefix values travel
along: of two neighbours with one leading symbol it is one more than the least value between the
suffixes that induced them; only the seeds' own values come from comparing text.

The order of the seeds (leftmost smaller suffixes) comes from naming their pieces and solving
the string of names by the same procedure, until its alphabet is too wide for buckets; that
last string is solved by doubling. Each string ends in its own terminator (symbol 0, below all others).

What stays in memory beyond `memory` is some 50 bytes for each seed (one in three or four places)
and the two arrays returned; text, kinds, run lengths, output, prefix values and queues are files.
"""

from __future__ import annotations

import os
import tempfile

import numpy as np

def _width(cap: int):
    """The narrowest type for values up to cap."""
    return np.uint8 if cap < 1 << 8 else np.uint16 if cap < 1 << 16 else np.int64


class Scratch:
    """Arrays that are files when large; removed with the object."""

    def __init__(self, memory: int):
        self.memory, self.used, self.folder = memory, 0, None

    def _path(self) -> str:
        if self.folder is None:
            self.folder = tempfile.TemporaryDirectory(prefix="induced-")
        self.used += 1
        return os.path.join(self.folder.name, str(self.used))

    def array(self, n: int, kind) -> np.ndarray:
        if n * np.dtype(kind).itemsize <= self.memory // 8:
            return np.zeros(n, kind)
        return np.memmap(self._path(), kind, "w+", shape=(n,))

    def close(self) -> None:
        if self.folder is not None:
            self.folder.cleanup()
            self.folder = None


class Buckets:
    """The priority queue: a FIFO of (suffix, place) per leading symbol, on disk beyond `memory`."""

    def __init__(self, scratch: Scratch):
        self.scratch, self.held, self.parts = scratch, 0, {}

    def put(self, symbol: np.ndarray, suffix: np.ndarray, place: np.ndarray) -> None:
        if not len(symbol):
            return
        order = np.argsort(symbol, kind="stable")
        symbol, suffix, place = symbol[order], suffix[order], place[order]
        cuts = np.flatnonzero(symbol[1:] != symbol[:-1]) + 1
        lo = 0
        for hi in [*cuts.tolist(), len(symbol)]:
            self.parts.setdefault(int(symbol[lo]), []).append((suffix[lo:hi].copy(), place[lo:hi].copy()))
            self.held += 16 * (hi - lo)
            lo = hi
        if self.held > self.scratch.memory // 4:
            for queue in self.parts.values():
                for i, part in enumerate(queue):
                    if not isinstance(part, str):
                        path = self.scratch._path() + ".npy"
                        np.save(path, np.stack(part))
                        queue[i] = path
            self.held = 0

    def take(self, symbol: int) -> tuple[np.ndarray, np.ndarray]:
        found = []
        for part in self.parts.pop(symbol, []):
            if isinstance(part, str):
                found.append(tuple(np.load(part)))
                os.unlink(part)
            else:
                self.held -= 16 * len(part[0])
                found.append(part)
        if not found:
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        return np.concatenate([x[0] for x in found]), np.concatenate([x[1] for x in found])


BLOCK = 1 << 20


def _classify(text: np.ndarray, scratch: Scratch, cap: int) -> tuple[np.ndarray, np.ndarray]:
    """Whether each suffix is larger than the next one, and how long its first symbol repeats; from right to left in blocks."""
    n = len(text)
    large, run = scratch.array(n, bool), scratch.array(n, _width(cap))
    symbol, next_large, next_run = -1, False, 0
    for hi in range(n, 0, -BLOCK):
        lo = max(0, hi - BLOCK)
        t = np.append(text[lo:hi].astype(np.int64), symbol)
        change = np.flatnonzero(t[:-1] != t[1:])
        place = np.arange(hi - lo)
        at = np.searchsorted(change, place)
        inside = at < len(change)
        end = change[np.minimum(at, max(0, len(change) - 1))] if len(change) else place
        block = np.where(inside, t[end] > t[np.minimum(end + 1, len(t) - 1)], next_large)
        length = np.where(inside, end - place + 1, hi - lo - place + next_run)
        large[lo:hi] = block & (t[:-1] != 0)  # the terminator is the least symbol, so the last place of a string is large
        run[lo:hi] = np.minimum(length, cap)
        symbol, next_large, next_run = int(t[0]), bool(large[lo]), int(length[0])
    return large, run


def _seeds(text: np.ndarray, large: np.ndarray) -> np.ndarray:
    """Places that are not large after one that is."""
    found = []
    for lo in range(0, len(text), BLOCK):
        part = large[max(0, lo - 1) : lo + BLOCK]
        found.append(max(0, lo - 1) + 1 + np.flatnonzero(~part[1:] & part[:-1]))
    return np.concatenate(found)


def _names(text: np.ndarray, large: np.ndarray, per: int, bits: int, start: np.ndarray, length: np.ndarray) -> np.ndarray:
    """Ranks of the pieces, equal pieces sharing one; one round per `per` symbols, over ties only."""
    rank = np.zeros(len(start), np.int64)
    live, done = np.arange(len(start)), 0
    while len(live):
        word = np.zeros(len(live), np.uint64)
        for j in range(per):
            at = start[live] + done + j
            here = done + j < length[live]
            at = np.where(here, at, 0)
            symbol = 2 * text[at].astype(np.uint64) + (~large[at]).astype(np.uint64)
            word |= np.where(here, symbol, np.uint64(0)) << np.uint64(bits * (per - 1 - j))
        order = np.lexsort((word, rank[live]))
        r, w = rank[live][order], word[order]
        new = np.concatenate(([True], (r[1:] != r[:-1]) | (w[1:] != w[:-1])))
        first = np.maximum.accumulate(np.where(new, np.arange(len(r)), 0))
        head = np.maximum.accumulate(np.where(np.concatenate(([True], r[1:] != r[:-1])), np.arange(len(r)), 0))
        ranked = r + first - head  # ranks are places, so that refining one group leaves the others alone
        size = np.diff(np.append(np.flatnonzero(new), len(r)))
        alone = np.repeat(size == 1, size)
        rank[live[order]] = ranked
        done += per
        keep = np.zeros(len(live), bool)
        keep[order] = ~alone
        live = live[keep & (length[live] > done)]
    return np.unique(rank, return_inverse=True)[1].astype(np.int64)


def _double(names: np.ndarray) -> np.ndarray:
    """Order of the suffixes of a string of names (0 ends each part), ties by place."""
    n = len(names)
    ends = np.flatnonzero(names == 0)
    stop = ends[np.searchsorted(ends, np.arange(n))]
    rank, step, longest = names.copy(), 1, int((stop - np.arange(n)).max(initial=0))
    while step <= longest:
        ahead = rank[np.minimum(np.arange(n) + step, stop)]
        order = np.lexsort((ahead, rank))
        r, a = rank[order], ahead[order]
        new = np.concatenate(([0], ((r[1:] != r[:-1]) | (a[1:] != a[:-1])).astype(np.int64)))
        rank = np.empty(n, np.int64)
        rank[order] = np.cumsum(new)
        if rank.max() == n - 1:
            break
        step *= 2
    return np.argsort(rank, kind="stable")


def _compare(text: np.ndarray, a: np.ndarray, b: np.ndarray, cap: int) -> np.ndarray:
    """Common prefix of each pair of suffixes, up to cap: for the seeds alone."""
    out = np.zeros(len(a), np.int64)
    live = np.arange(len(a))
    n = len(text)
    for d in range(cap):
        x, y = a[live] + d, b[live] + d
        ok = (x < n) & (y < n)
        same = np.zeros(len(live), bool)
        same[ok] = (text[x[ok]] == text[y[ok]]) & (text[x[ok]] != 0)
        live = live[same]
        if not len(live):
            break
        out[live] += 1
    return out


def _between(values: np.ndarray, places: np.ndarray) -> np.ndarray:
    """Least of values over (places[k], places[k+1]] for each k; places rise."""
    if len(places) < 2:
        return np.zeros(0, np.int64)
    return np.minimum.reduceat(values[: places[-1] + 1], places[:-1] + 1).astype(np.int64)


class _Pass:
    """One sweep over the buckets: output places, common-prefix values and the queue."""

    def __init__(self, text, large, want_large, run, scratch, cap):
        self.text, self.large, self.want, self.run, self.cap = text, large, want_large, run, cap
        self.out, self.lcp, self.n = scratch.array(len(text), np.int64), scratch.array(len(text), _width(cap)), 0
        self.queue = Buckets(scratch)

    def _emit(self, suffix, lcp):
        m = self.n
        self.out[m : m + len(suffix)] = suffix
        self.lcp[m : m + len(suffix)] = np.minimum(lcp, self.cap)
        self.n += len(suffix)
        return m

    def _induce(self, suffix, first, symbol):
        """Queue the predecessors of the wanted kind; those of the same symbol come back for the next round."""
        place = first + np.arange(len(suffix), dtype=np.int64)
        ok = suffix > 0
        before, place = suffix[ok] - 1, place[ok]
        s = self.text[before]
        ok = (self.large[before] == self.want) & (s != 0)
        before, place, s = before[ok], place[ok], s[ok]
        here = s == symbol
        self.queue.put(s[~here], before[~here], place[~here])
        return before[here], place[here]

    def bucket(self, symbol, seeds, seed_lcp):
        last_place, last = None, None
        suffix, place = self.queue.take(symbol)
        while len(suffix):
            joined = place if last_place is None else np.concatenate(([last_place], place))
            lcp = 1 + _between(self.lcp, joined)
            first = self._emit(suffix, lcp if last_place is not None else np.concatenate(([0], lcp)))
            last_place, last = int(place[-1]), int(suffix[-1])
            suffix, place = self._induce(suffix, first, symbol)
        if len(seeds):
            lcp = seed_lcp.copy()
            lcp[0] = 0 if last is None or symbol == 0 else min(int(self.run[last]), int(self.run[seeds[0]]))
            first = self._emit(seeds, lcp)
            self._induce(seeds, first, -1)


def sort_suffixes(text: np.ndarray, memory: int = 64 << 20, scratch: Scratch | None = None, cap: int = 255) -> tuple[np.ndarray, np.ndarray]:
    """(suffixes in order, common prefix of each with the one before): terminators left out.

    text: integers; every string in it ends in 0. Suffixes end before their terminator; equal
    ones stand in order of place. Common-prefix values saturate at `cap`. Empty text gives empty arrays.
    """
    n = len(text)
    if not n:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    scratch = scratch or Scratch(memory)
    if text[-1] != 0:
        raise ValueError("the text must end in a terminator")
    top = max(int(text[lo : lo + BLOCK].max()) for lo in range(0, n, BLOCK))
    large, run = _classify(text, scratch, cap)
    seed = _seeds(text, large)
    if not len(seed):  # only empty strings
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    bits = max(2, int(2 * top + 1).bit_length())
    length = np.where(text[seed] == 0, 1, np.append(seed[1:], n) - seed + 1)
    names = _names(text, large, 62 // bits, bits, seed, length)
    count = int(names.max()) + 1
    if count <= 4096 and len(seed) > 65536:
        order, _ = sort_suffixes(names, memory, scratch)
        order = np.concatenate((np.flatnonzero(names == 0), order))
    else:
        order = _double(names)
    seeds = seed[order]
    seed_lcp = np.concatenate(([0], _compare(text, seeds[:-1], seeds[1:], cap)))
    symbols = text[seeds]

    up = _Pass(text, large, True, run, scratch, cap)
    alphabet = np.unique(np.concatenate([np.unique(text[lo : lo + BLOCK]) for lo in range(0, n, BLOCK)]))
    lo = np.searchsorted(symbols, alphabet)
    hi = np.searchsorted(symbols, alphabet, side="right")
    for c, a, b in zip(alphabet.tolist(), lo.tolist(), hi.tolist()):
        up.bucket(c, seeds[a:b], seed_lcp[a:b])
    placed = np.flatnonzero(large[up.out[: up.n]])
    larges = up.out[placed][::-1]
    near = np.concatenate(([0], _between(up.lcp[: up.n], placed)))  # of each with the one below it
    near = np.concatenate(([0], near[1:][::-1]))
    symbols = text[larges]

    down = _Pass(text, large, False, run, scratch, cap)
    rising = symbols[::-1]
    for c in alphabet[::-1].tolist():
        if c == 0:
            break
        a, b = len(rising) - np.searchsorted(rising, c, side="right"), len(rising) - np.searchsorted(rising, c)
        down.bucket(c, larges[a:b], near[a:b])
    m = down.n
    lcp = np.zeros(m, np.int64)
    lcp[1:] = down.lcp[1:m][::-1]
    return np.asarray(down.out[:m])[::-1].astype(np.int64), lcp
