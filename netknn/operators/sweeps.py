"""Labels of many POIs at every anchor, by sweeps over a gap graph in arrays; used inside vectorised Python stages and nowhere else.

Anchors between two gaps are folded into chains.  The others are put in the order of their distance from one POI of a batch; POIs near it have nearly
the same order, so sweeps up and down through its levels, for all POIs of the batch at once, soon change nothing any more.  Only then are
the distances taken, so the order decides how long it takes and never what comes out.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd

from netknn.operators.graphkernel import Compact, spread

UNKNOWN = 1 << 14  # counter of a label whose way isn't counted yet


class Chains:
    """Nodes that aren't between just two gaps, and the chains of gaps between them.

    ``ends[i]`` are the two ends of chain i (places in ``kept``), ``whole[i]`` its length and ``hops[i]`` its gaps; a folded node has its ``chain``, and
    ``along`` and ``nth``, its distance and gaps from the first end.
    """

    def __init__(self, start: np.ndarray, to: np.ndarray, length: np.ndarray):
        n = len(start) - 1
        src = np.repeat(np.arange(n), np.diff(start))
        far = src != to  # a loop is on no shortest way
        src, to, length = src[far], to[far].astype(np.int64), length[far].astype(np.int64)
        start = np.searchsorted(src, np.arange(n + 1))
        up, down = np.flatnonzero(src < to), np.flatnonzero(src > to)
        up, down = up[np.lexsort((length[up], to[up], src[up]))], down[np.lexsort((length[down], src[down], to[down]))]
        back = np.empty(len(src), dtype=np.int64)
        back[up], back[down] = down, up
        inner = np.diff(start) == 2
        while True:
            heads = np.flatnonzero(~inner[src])
            at, last, total, hops = to[heads], heads.copy(), length[heads], np.ones(len(heads), dtype=np.int64)
            live, met = np.arange(len(heads)), []
            while len(live := live[inner[at[live]]]):
                node = at[live]
                met.append((live, node, total[live], hops[live]))
                k = start[node]
                following = np.where(back[last[live]] == k, k + 1, k)
                last[live], at[live] = following, to[following]
                total[live] += length[following]
                hops[live] += 1
            chain, node, along, nth = (np.concatenate(x) for x in zip(*met)) if met else (np.zeros(0, dtype=np.int64),) * 4
            lost = inner.copy()
            lost[node] = False
            if not lost.any():
                break
            inner &= ~lost  # rings without any other node
        once = heads < back[last]  # each chain was walked from both ends
        number = np.cumsum(once) - 1
        mine = once[chain]
        self.kept = np.flatnonzero(~inner)
        self.place = np.full(n, -1, dtype=np.int64)
        self.place[self.kept] = np.arange(len(self.kept))
        self.ends = np.stack([self.place[src[heads[once]]], self.place[at[once]]])
        self.whole, self.hops = total[once], hops[once]
        self.chain, self.along, self.nth = (np.full(n, -1, dtype=np.int64) for _ in range(3))
        self.chain[node[mine]], self.along[node[mine]], self.nth[node[mine]] = number[chain[mine]], along[mine], nth[mine]
        self.folded = np.flatnonzero(inner)
        self.folded = self.folded[np.argsort(self.chain[self.folded], kind="stable")]
        self.first = np.searchsorted(self.chain[self.folded], np.arange(len(self.whole) + 1))
        open_ = self.ends[0] != self.ends[1]
        a, b, w, h = self.ends[0][open_], self.ends[1][open_], self.whole[open_], self.hops[open_]
        self.arcs = tuple(np.concatenate(x) for x in ((a, b), (b, a), (w, w), (h, h)))
        # No distance is more than all lengths; a seed's own distance is that of one gap.
        self.kind = np.int32 if int(length.sum()) < 1 << 29 else np.int64
        self.far = 1 << (30 if self.kind is np.int32 else 60)
        self.nodes = n
        self.levels = Levels(self, np.zeros(len(self.kept), dtype=np.int64))

    @classmethod
    def of(cls, g: Compact) -> Chains:
        """Of a whole graph, made once in each worker."""
        if "chains" not in vars(g):
            vars(g)["chains"] = cls(g.arrays["start"], g.arrays["to"], g.arrays["length"])
        return vars(g)["chains"]

    def batch(self, row: np.ndarray, node: np.ndarray, dist: np.ndarray, pois: int) -> Batch:
        """Distances of POIs ``0 .. pois - 1`` from seeds (row, node, dist)."""
        row, node, dist = (np.asarray(x, dtype=np.int64) for x in (row, node, dist))
        middle = row == row[len(row) // 2] if len(row) else row == 0
        one = Batch(self, np.zeros(int(middle.sum()), dtype=np.int64), node[middle], dist[middle], 1)
        key = np.empty(len(self.kept), dtype=np.int64)
        key[self.levels.order] = one.dist[:, 0]
        self.levels = Levels(self, key)
        return Batch(self, row, node, dist, pois)


class Levels:
    """Nodes in the order of a key, in levels without a chain inside; ``place`` is where a node stands in ``order``."""

    def __init__(self, chains: Chains, key: np.ndarray):
        src, dst, w, h = chains.arcs
        n = len(key)
        rank = np.empty(n, dtype=np.int64)
        rank[np.argsort(key, kind="stable")] = np.arange(n)
        rising = rank[src] < rank[dst]
        below = np.bincount(dst[rising], minlength=n)
        u, v = src[rising], dst[rising]
        by = np.argsort(u, kind="stable")
        v, start = v[by], np.searchsorted(u[by], np.arange(n + 1))
        level, left, now, nth = np.zeros(n, dtype=np.int64), below.copy(), np.flatnonzero(below == 0), 0
        while len(now):
            level[now] = nth
            met = v[spread(start[now], start[now + 1])[1]]
            np.subtract.at(left, met, 1)
            now, nth = np.unique(met[left[met] == 0]), nth + 1
        self.order = np.lexsort((-below, level))
        self.place = np.empty(n, dtype=np.int64)
        self.place[self.order] = np.arange(n)
        self.level = level[self.order]
        self.edges = np.searchsorted(self.level, np.arange(nth + 1))
        self.low = self._steps(chains, rising, nth)
        self.high = self._steps(chains, ~rising, nth)

    def _steps(self, chains: Chains, mine: np.ndarray, levels: int) -> list[list[tuple]]:
        """For each level (to, from, length, gaps) of its arcs, each node's first, second and so on together."""
        src, dst, w, h = (x[mine] for x in chains.arcs)
        u, v = self.place[src], self.place[dst]
        by = np.argsort(v, kind="stable")
        u, v, w, h = u[by], v[by], w[by].astype(chains.kind)[:, None], h[by][:, None]
        slot = np.arange(len(v)) - np.searchsorted(v, v)
        of = self.level[v]
        by = np.lexsort((v, slot, of))
        u, v, w, h, slot, of = u[by], v[by], w[by], h[by], slot[by], of[by]
        cuts = np.flatnonzero(np.concatenate([[True], (slot[1:] != slot[:-1]) | (of[1:] != of[:-1])])) if len(v) else np.zeros(0, dtype=np.int64)
        out: list[list[tuple]] = [[] for _ in range(levels)]
        for lo, hi in zip(cuts.tolist(), [*cuts[1:].tolist(), len(v)]):
            first, last = int(v[lo]), int(v[hi - 1])
            to = slice(first, last + 1) if last - first == hi - 1 - lo else v[lo:hi]
            out[of[lo]].append((to, u[lo:hi], w[lo:hi], h[lo:hi]))
        return out


class Batch:
    """``dist`` of the nodes in the order of ``levels``, one column a POI; whatever can't be reached is at ``chains.far``."""

    def __init__(self, chains: Chains, row: np.ndarray, node: np.ndarray, dist: np.ndarray, pois: int):
        self.chains, self.levels, self.pois = chains, chains.levels, pois
        place, chain = self.levels.place, chains.chain[node]
        kept, inside = np.flatnonzero(chain < 0), np.flatnonzero(chain >= 0)
        # A seed inside a chain counts at both ends of this; nodes beside it in the chain are reached by ``own``.
        c = chain[inside]
        p, q = chains.along[node[inside]], chains.whole[c] - chains.along[node[inside]]
        gaps, rest = chains.nth[node[inside]], chains.hops[c] - chains.nth[node[inside]]
        self.seeds = (
            np.concatenate([place[chains.place[node[kept]]], place[chains.ends[0][c]], place[chains.ends[1][c]]]),
            np.concatenate([row[kept], row[inside], row[inside]]),
            np.concatenate([dist[kept], dist[inside] + p, dist[inside] + q]),
            np.concatenate([dist[kept] > 0, (dist[inside] > 0) + gaps, (dist[inside] > 0) + rest]).astype(np.int64),
        )
        nth = np.zeros(len(inside), dtype=np.int64)
        by = np.argsort(row[inside], kind="stable")
        nth[by] = np.arange(len(inside)) - np.searchsorted(row[inside][by], row[inside][by])
        self.own = [(row[inside[nth == k]], c[nth == k], node[inside[nth == k]], dist[inside[nth == k]]) for k in range(int(nth.max()) + 1 if len(nth) else 0)]
        self.dist = np.full((len(place), pois), chains.far, dtype=chains.kind)
        np.minimum.at(self.dist, self.seeds[:2], self.seeds[2].astype(chains.kind))
        if len(self.seeds[0]):
            of = self.levels.level[self.seeds[0]]
            low = self._down(int(of.max()))
            self._up(int(of.min()) if low is None else min(low, int(of.min())))
            while (low := self._down(len(self.levels.low) - 1)) is not None:
                self._up(low)

    def _up(self, lowest: int) -> None:
        d = self.dist
        for level in range(lowest, len(self.levels.low)):
            for to, u, w, _ in self.levels.low[level]:
                more = d[u]
                more += w
                if isinstance(to, slice):
                    np.minimum(d[to], more, out=d[to])
                else:
                    d[to] = np.minimum(d[to], more)

    def _down(self, highest: int) -> int | None:
        """The lowest level in which a distance got less."""
        d, found = self.dist, None
        for level in range(highest, -1, -1):
            for to, u, w, _ in self.levels.high[level]:
                more = d[u]
                more += w
                held = d[to]
                if (more < held).any():
                    d[to] = np.minimum(held, more)
                    found = level
        return found

    def counters(self, stride: int) -> np.ndarray:
        """The counter of every label beside ``dist``, that of ``label_search``: the least of those that shortest ways bring."""
        at, row, dist, steps = self.seeds
        self.count = np.full(self.dist.shape, UNKNOWN, dtype=np.int16)
        self.base = np.full(self.dist.shape, UNKNOWN, dtype=np.int16)
        tight = self.dist[at, row] == dist
        np.minimum.at(self.base, (at[tight], row[tight]), (steps[tight] % stride).astype(np.int16))
        if len(at):
            # A counter may get larger when its parent's changes, so each pass takes them all anew.
            levels = range(len(self.levels.low))
            self._count(range(int(self.levels.level[at].max()), -1, -1), stride)
            self._count(levels, stride)
            while self._count(reversed(levels), stride) and self._count(levels, stride):
                pass
        return self.count

    def _count(self, levels, stride: int) -> bool:
        d, c, changed = self.dist, self.count, False
        for level in levels:
            lo, hi = int(self.levels.edges[level]), int(self.levels.edges[level + 1])
            new = self.base[lo:hi].copy()
            for to, u, w, h in (*self.levels.low[level], *self.levels.high[level]):
                more = d[u]
                more += w
                step = c[u]
                way = (more == d[to]) & (step < stride)
                step += (h % stride).astype(np.int16)
                step[step >= stride] -= stride
                step[~way] = UNKNOWN
                part = slice(to.start - lo, to.stop - lo) if isinstance(to, slice) else to - lo
                new[part] = np.minimum(new[part], step)
            if (new != c[lo:hi]).any():
                c[lo:hi] = new
                changed = True
        return changed

    def everywhere(self) -> np.ndarray:
        """Distances of all nodes, in their own order, one column a POI."""
        chains, place = self.chains, self.levels.place
        out = np.empty((chains.nodes, self.pois), dtype=chains.kind)
        out[chains.kept] = self.dist[place]
        for lo in range(0, len(chains.folded), 4096):
            node = chains.folded[lo : lo + 4096]
            c, p = chains.chain[node], chains.along[node]
            one, other = self.dist[place[chains.ends[0][c]]], self.dist[place[chains.ends[1][c]]]
            one += p[:, None].astype(chains.kind)
            other += (chains.whole[c] - p)[:, None].astype(chains.kind)
            out[node] = np.minimum(one, other)
        for row, c, seed, dist in self.own:
            i, j = spread(chains.first[c], chains.first[c + 1])
            node = chains.folded[j]
            beside = dist[i] + np.abs(chains.along[node] - chains.along[seed[i]])
            out[node, row[i]] = np.minimum(out[node, row[i]], beside.astype(chains.kind))
        return np.minimum(out, chains.far, out=out)

    def of_pairs(self, row: np.ndarray, node: np.ndarray, stride: int | None = None) -> tuple[np.ndarray, np.ndarray]:
        """(dist, counter) of pairs of a POI and a node; the counter of a uniform ``stride``, or 0 without one."""
        chains, place = self.chains, self.levels.place
        dist, count = np.full(len(row), chains.far, dtype=np.int64), np.full(len(row), UNKNOWN, dtype=np.int64)
        held = self.counters(stride) if stride else None
        c = chains.chain[node]
        kept, inside = np.flatnonzero(c < 0), np.flatnonzero(c >= 0)
        at = place[chains.place[node[kept]]]
        dist[kept] = self.dist[at, row[kept]]
        if stride:
            count[kept] = held[at, row[kept]]
        ways = []
        r, x, c = row[inside], node[inside], c[inside]
        for end, far, steps in ((0, chains.along[x], chains.nth[x]), (1, chains.whole[c] - chains.along[x], chains.hops[c] - chains.nth[x])):
            at = place[chains.ends[end][c]]
            ways.append((self.dist[at, r] + far, held[at, r] + steps if stride else None))
        for of, own, seed, d in self.own:
            mine, s = np.full(self.pois, -1, dtype=np.int64), np.zeros(self.pois, dtype=np.int64)
            mine[of], s[of] = own, np.arange(len(of))
            here, s = mine[r] == c, s[r]
            far = np.where(here, d[s] + np.abs(chains.along[x] - chains.along[seed[s]]), chains.far)
            ways.append((far, (d[s] > 0) + np.abs(chains.nth[x] - chains.nth[seed[s]])))
        dist[inside] = np.min([w[0] for w in ways], axis=0) if len(inside) else 0
        if stride:
            for far, steps in ways:
                steps = np.where(far == dist[inside], steps % stride, UNKNOWN)
                count[inside] = np.minimum(count[inside], steps)
        return dist, count if stride else np.zeros(len(row), dtype=np.int64)


def batches(poi: np.ndarray, tile: np.ndarray, many: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(ids, rows) of runs of up to ``many`` POIs, none of two tiles; ``poi`` and ``tile`` are those of the rows.

    Runs come in no order of place, so that whoever looks for the nearest soon has something near.
    """
    tile = pd.factorize(tile, sort=True)[0]
    by = np.lexsort((poi, tile))
    new = np.ones(len(by), dtype=bool)
    new[1:] = (poi[by][1:] != poi[by][:-1]) | (tile[by][1:] != tile[by][:-1])
    first = np.flatnonzero(new)
    edges = np.searchsorted(tile[by][first], np.arange(tile.max() + 2 if len(tile) else 1))
    runs = []
    for lo, hi in zip(edges[:-1].tolist(), edges[1:].tolist()):
        parts = -(-(hi - lo) // many)
        runs += [(lo + (hi - lo) * k // parts, lo + (hi - lo) * (k + 1) // parts) for k in range(parts)]
    first = np.append(first, len(by))
    for k in np.random.default_rng(0).permutation(len(runs)):
        lo, hi = runs[k]
        rows = by[first[lo] : first[hi]]
        yield poi[by[first[lo:hi]]], rows
