"""Sums of swap scores in blocks of arrays: the part of `nested.top` that each task does on its own units."""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa

MOST = 50_000  # candidates held before they are cut to the best


class Shares:
    """The contexts of all seeds, by id, with what the scores of a unit need besides its own pairs.

    starts: (id, gap, right, seed, share in each corpus), in order of ids; own: both masses of each seed.
    """

    def __init__(self, starts: Sequence[tuple], seeds: Sequence[str], own: dict, gaps: Sequence[int], corpora: Sequence[int], beta: dict, norm: int, k: int):
        self.seeds, self.corpora, self.norm, self.k, self.n_gaps = list(seeds), list(corpora), norm, k, len(gaps)
        at, place = {u: n for n, u in enumerate(seeds)}, {g: n for n, g in enumerate(gaps)}
        ids = np.array([s[0] for s in starts], np.int64)
        self.first = np.searchsorted(ids, np.arange((ids[-1] if len(ids) else -1) + 2))
        self.gap, self.right = np.array([place[s[1]] for s in starts], np.int64), np.array([s[2] for s in starts], bool)
        self.seed, self.share = np.array([at[s[3]] for s in starts], np.int64), np.array([s[4:] for s in starts], float).reshape(-1, len(corpora))
        self.weight = np.array([beta.get(g, 0.0) for g in gaps])
        none = [[0] * len(corpora)] * len(gaps)
        both = np.array([own.get(u, (none, none)) for u in seeds], float).reshape(len(seeds), 2, len(gaps), len(corpora))
        self.places = both[:, 0] * both[:, 1]  # seed, gap, corpus

    def best(self, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """(corpus, target, associate, score) of rows(id, node, w0, ..., h) in order of h, a hash of the node, the k best of a corpus and target; ids under 0 are masses of the node."""
        held, least = [], np.full((len(self.corpora), len(self.seeds)), -np.inf)
        for names, part in self._blocks(batches):
            for c, i, score, node in self._scores(names, part):
                log = np.round(np.log(score), 6)
                good = log >= least[c, i]
                held.append((np.full(good.sum(), c), i[good], log[good], names[node[good]], score[good]))
            if sum(len(h[0]) for h in held) > MOST:
                held = [self._cut(held, least)]
        if held:
            c, i, _, node, score = self._cut(held, least)
            target = np.array(self.seeds, object)[i]
            yield pa.RecordBatch.from_arrays([pa.array(np.array(self.corpora)[c], pa.int32()), pa.array(target, pa.string()), pa.array(node, pa.string()), pa.array(score)], ["corpus", "target", "associate", "score"])

    def _cut(self, held, least):
        """The k best of each corpus and seed, ties by name; least becomes the score of the last of them."""
        c, i, log, node, score = (np.concatenate(x) for x in zip(*held))
        order = np.lexsort((node.astype(str), -log, i, c))
        c, i, log, node, score = c[order], i[order], log[order], node[order], score[order]
        key = c * len(self.seeds) + i
        rank = np.arange(len(key)) - np.searchsorted(key, key)
        last = rank == self.k - 1
        least[c[last], i[last]] = log[last]
        kept = rank < self.k
        return c[kept], i[kept], log[kept], node[kept], score[kept]

    def _blocks(self, batches):
        """(names, (node, id, w)) of whole nodes: those of the last hash of a batch wait for the next."""
        wait = None
        for batch in batches:
            table = pa.Table.from_batches([batch])
            table = table if wait is None else pa.concat_tables([wait, table])
            if not len(table):
                continue
            h = table.column("h").to_numpy()
            cut = int(np.searchsorted(h, h[-1]))
            wait = table.slice(cut)
            if cut:
                yield self._arrays(table.slice(0, cut))
        if wait is not None and len(wait):
            yield self._arrays(wait)

    def _arrays(self, table):
        node = table.column("node").combine_chunks().dictionary_encode()
        w = np.stack([table.column(f"w{n}").to_numpy().astype(float) for n in range(len(self.corpora))], 1)
        return np.array(node.dictionary.to_pylist(), object), (node.indices.to_numpy().astype(np.int64), table.column("id").to_numpy().astype(np.int64), w)

    def _scores(self, names, part):
        """(corpus place, seed, score, node), arrays, of the pairs with a score in the corpus."""
        node, at, w = part
        gaps, seeds = self.n_gaps, len(self.seeds)
        mass = np.zeros((len(names), 2 * gaps, len(self.corpora)))
        own = at < 0
        mass[node[own], -1 - at[own]] = w[own]
        node, at, w = node[~own], at[~own], w[~own]
        times = self.first[at + 1] - self.first[at]
        row = np.repeat(np.arange(len(at)), times)
        start = np.arange(len(row)) + np.repeat(self.first[at] - np.cumsum(times) + times, times)
        cell = (node[row] * gaps + self.gap[start]) * seeds + self.seed[start]
        right = self.right[start]
        seen = np.zeros((2, len(names) * gaps * seeds), bool)
        seen[0, cell[right]], seen[1, cell[~right]] = True, True
        seen = seen[0] & seen[1]
        cells = np.flatnonzero(seen)
        if not len(cells):
            return
        number = np.cumsum(seen) - 1
        sides = []
        for side in (right, ~right):
            some = side & seen[cell]
            sides.append((number[cell[some]], row[some], start[some]))
        of, gap, seed = cells // (gaps * seeds), cells // seeds % gaps, cells % seeds
        pair, back = np.unique(of * seeds + seed, return_inverse=True)
        for c in range(len(self.corpora)):
            total, count = [], []
            for key, r, s in sides:
                share = self.share[s, c] * w[r, c]
                total.append(np.bincount(key, share, len(cells)))
                count.append(np.bincount(key[share > 0], minlength=len(cells)).astype(float))
            good = (count[0] > 0) & (count[1] > 0)
            if not good.any():
                continue
            f, g, i = of[good], gap[good], seed[good]
            places = mass[f, 2 * g, c] * mass[f, 2 * g + 1, c] * self.places[i, g, c]
            found = (total[0][good] * total[1][good]) ** 2 / places / (count[0][good] * count[1][good]) ** self.norm * self.weight[g]
            score = np.bincount(back[good], found, len(pair))
            some = np.flatnonzero(score > 0)
            yield c, pair[some] % seeds, score[some], pair[some] // seeds
