"""Label searches over a gap graph in arrays; used inside vectorised Python stages and nowhere else."""

from __future__ import annotations

from array import array
from collections.abc import Iterable
from dataclasses import dataclass
from functools import cached_property
from heapq import heapify, heappop, heappush

import numpy as np
import pandas as pd


@dataclass
class Compact:
    """Gap graph as adjacency arrays: of node i the entries ``start[i]:start[i+1]`` of ``to``, ``length`` and ``hot``.

    ``hot`` of an arc says whether the edge by which the far end is reached is hot, ``near_hot`` of a node whether any incident gap is.  Only arrays
    travel; lists, which searches with a heap read and which take some ten times the room, are made from them where they are used.
    """

    ids: np.ndarray
    arrays: dict[str, np.ndarray]

    @cached_property
    def start(self) -> list:
        return self.arrays["start"].tolist()

    @cached_property
    def to(self) -> list:
        return self.arrays["to"].tolist()

    @cached_property
    def length(self) -> list:
        return self.arrays["length"].tolist()

    @cached_property
    def hot(self) -> list:
        return self.arrays["hot"].tolist()

    @cached_property
    def near_hot(self) -> list:
        return self.arrays["near_hot"].tolist()

    def __getstate__(self) -> dict:
        return {"ids": self.ids, "arrays": self.arrays}

    @classmethod
    def of(cls, gaps: pd.DataFrame) -> Compact:
        """From columns a, b, len and, for zones, hot_a, hot_b, hot_any."""
        flagged = "hot_a" in gaps
        a, b, n = (gaps[c].to_numpy() for c in ("a", "b", "len"))
        ids = np.unique(np.concatenate([a, b])).astype(np.int64)
        small = np.int32 if len(n) < 1 << 30 and int(n.max(initial=0)) < 1 << 30 else np.int64
        ia, ib, n = np.searchsorted(ids, a).astype(small), np.searchsorted(ids, b).astype(small), n.astype(small)
        src, dst, w = np.concatenate([ia, ib]), np.concatenate([ib, ia]), np.concatenate([n, n])
        hot = np.concatenate([gaps["hot_b"], gaps["hot_a"]]).astype(bool) if flagged else np.zeros(len(src), dtype=bool)
        near = np.zeros(len(ids), dtype=bool)
        if flagged:
            some = gaps["hot_any"].to_numpy().astype(bool)
            near[ia[some]] = near[ib[some]] = True
        order = np.argsort(src, kind="stable")
        start = np.concatenate([[0], np.cumsum(np.bincount(src, minlength=len(ids)))]).astype(np.int64)
        return cls(ids, {"start": start, "to": dst[order], "length": w[order], "hot": hot[order], "near_hot": near})

    def within(self, inside: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(start, to, arc) of the arcs between nodes ``inside``, which are sorted: ends are places in ``inside``, ``arc`` numbers in this graph."""
        a = self.arrays
        place = np.full(len(self.ids), -1, dtype=np.int64)
        place[inside] = np.arange(len(inside))
        src, arc = spread(a["start"][inside], a["start"][inside + 1])
        to = place[a["to"][arc]]
        src, to, arc = src[to >= 0], to[to >= 0], arc[to >= 0]
        return np.searchsorted(src, np.arange(len(inside) + 1)), to, arc

    def index(self, anchor_ids) -> np.ndarray:
        """Positions of anchors; -1 for one without gaps."""
        wanted = np.asarray(anchor_ids, dtype=np.int64)
        if not len(self.ids):
            return np.full(len(wanted), -1, dtype=np.int64)
        at = np.minimum(np.searchsorted(self.ids, wanted), len(self.ids) - 1)
        return np.where(self.ids[at] == wanted, at, -1)


def spread(lo: np.ndarray, hi: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(i, j) for every j from ``lo[i]`` to below ``hi[i]``."""
    many = hi - lo
    i = np.repeat(np.arange(len(lo)), many)
    return i, np.arange(len(i)) - np.repeat(np.cumsum(many) - many - lo, many)


class Days:
    """Arrivals by distance, handed out one distance at a time."""

    def __init__(self):
        self.waiting: dict[int, list[tuple[np.ndarray, ...]]] = {}
        self.days: list[int] = []

    def add(self, dist: np.ndarray, *columns: np.ndarray) -> None:
        order = np.argsort(dist, kind="stable")
        dist = dist[order]
        edges = np.flatnonzero(np.concatenate([[True], dist[1:] != dist[:-1]])) if len(dist) else np.zeros(0, dtype=int)
        for lo, hi in zip(edges.tolist(), [*edges[1:].tolist(), len(dist)]):
            day = int(dist[lo])
            if day not in self.waiting:
                self.waiting[day] = []
                heappush(self.days, day)
            self.waiting[day].append(tuple(c[order[lo:hi]] for c in columns))

    def __iter__(self):
        while self.days:
            day = heappop(self.days)
            yield day, *(np.concatenate(x) for x in zip(*self.waiting.pop(day), strict=True))


def label_search(g: Compact, seeds: list[tuple[int, int, int, bool]], threshold, cap: int | None, inside: dict[int, int] | None = None, reach: int | None = None) -> list[tuple[int, int, int, int, int]]:
    """(poi, node, dist, counter, parent) of all labels settled in one joint search.

    ``seeds`` are (poi, node, dist, hot); ``threshold(node, hot)`` is the count at which an arrival turns the
    node into a beacon and sets the counter back to 0.  Of equal distances the smaller (counter, parent) wins.
    With ``cap`` a node settles only its first ``cap`` POIs by (distance, id) and passes only these on.
    Nodes that aren't ``inside`` are left out, and so are labels farther than ``reach``.
    """
    heap: list[tuple[int, int, int, int, int]] = []
    for poi, node, dist, hot in seeds:
        if reach is not None and dist > reach:
            continue
        counter = 0
        if dist > 0:
            counter = 1 if threshold(node, hot) > 1 else 0
        heappush(heap, (dist, poi, node, counter, -1))
    settled: set[tuple[int, int]] = set()
    filled: dict[int, int] = {}
    out = []
    ids = g.ids
    while heap:
        dist, poi, node, counter, parent = heappop(heap)
        if (poi, node) in settled:
            continue
        if cap is not None:
            if filled.get(node, 0) >= cap:
                continue
            filled[node] = filled.get(node, 0) + 1
        settled.add((poi, node))
        out.append((poi, node, dist, counter, parent))
        here = int(ids[node])
        for k in range(g.start[node], g.start[node + 1]):
            to = g.to[k]
            if (poi, to) in settled or (cap is not None and filled.get(to, 0) >= cap) or (inside is not None and to not in inside):
                continue
            far, arrived = dist + g.length[k], counter + 1
            if reach is not None and far > reach:
                continue
            heappush(heap, (far, poi, to, 0 if arrived >= threshold(to, g.hot[k]) else arrived, here))
    return out


def capped_labels(g: Compact, seeds: tuple[np.ndarray, ...], limits: np.ndarray, cap: int, inside: np.ndarray, groups: int = 1, reach: float = float("inf")) -> tuple[np.ndarray, ...]:
    """(poi, group, node, dist, counter, parent) arrays: the labels of ``label_search`` with a cap, whatever has one distance settled together.

    ``seeds`` are arrays (poi, group, node, dist, counter); groups of POIs don't meet: a node settles ``cap`` of each.  ``limits`` is the
    threshold of each arc.  Nodes that aren't ``inside``, which is sorted, are left out, and so are labels farther than ``reach``.
    """
    start, to, arc = g.within(inside)
    length, limit, n = g.arrays["length"][arc].astype(np.int64), limits[arc], len(inside)
    poi, group, node, dist, counter = seeds
    days = Days()
    days.add(dist, group * n + np.searchsorted(inside, node), poi, counter, np.full(len(poi), -1, dtype=np.int64))
    kept = np.full((groups * n, cap), np.iinfo(np.int64).min, dtype=np.int64)
    filled = np.zeros(groups * n, dtype=np.int64)
    out = []
    for now, key, poi, c, parent in days:
        if now > reach:
            break
        new = (filled[key] < cap) & ~(kept[key] == poi[:, None]).any(axis=1)
        key, poi, c, parent = key[new], poi[new], c[new], parent[new]
        order = np.lexsort((parent, c, poi, key))
        key, poi, c, parent = key[order], poi[order], c[order], parent[order]
        first = np.ones(len(key), dtype=bool)
        first[1:] = (key[1:] != key[:-1]) | (poi[1:] != poi[:-1])
        key, poi, c, parent = key[first], poi[first], c[first], parent[first]
        place = filled[key] + np.arange(len(key)) - np.searchsorted(key, key)
        fits = place < cap
        key, poi, c, parent, place = key[fits], poi[fits], c[fits], parent[fits], place[fits]
        if not len(key):
            continue
        kept[key, place] = poi
        np.add.at(filled, key, 1)
        out.append((poi, key, np.full(len(key), now), c, parent))
        here = key % n
        i, j = spread(start[here], start[here + 1])
        far = (key - here)[i] + to[j]
        left = filled[far] < cap
        i, j, far = i[left], j[left], far[left]
        arrived = c[i] + 1
        days.add(now + length[j], far, poi[i], np.where(arrived >= limit[j], 0, arrived), here[i])
    if not out:
        return tuple(np.zeros(0, dtype=np.int64) for _ in range(6))
    poi, key, dist, c, parent = (np.concatenate(x) for x in zip(*out))
    return poi, key // n, inside[key % n], dist, c, np.where(parent < 0, -1, g.ids[inside[parent]])


def dense_labels(g: Compact, seeds: list[tuple[int, int, int, bool]], limits: np.ndarray, pois: int) -> tuple[np.ndarray, np.ndarray]:
    """(dist, counter) of every node from each of ``pois`` POIs, two matrices of one row a POI; -1 where it can't be reached.

    The labels of ``label_search`` without a cap, for seeds (row, node, dist, hot), all POIs at once: whatever has one distance is settled
    together, distance after distance.  ``limits`` is the threshold of each arc, and of an arrival at a seed by its hot flag after these.
    """
    n = len(g.ids)
    start, to, length = np.asarray(g.start), np.asarray(g.to, dtype=np.int64), np.asarray(g.length, dtype=np.int64)
    dist, count = np.full(pois * n, -1, dtype=np.int64), np.zeros(pois * n, dtype=np.int16)
    waiting: dict[int, list[tuple]] = {}
    for row, node, d, hot in seeds:
        c = 1 if d > 0 and limits[len(to) + (2 * node + hot)] > 1 else 0
        waiting.setdefault(d, []).append((np.array([row * n + node]), np.array([c]), np.array([-1])))
    days = list(waiting)
    heapify(days)
    while days:
        now = heappop(days)
        key, c, parent = (np.concatenate(x) for x in zip(*waiting.pop(now), strict=True))
        new = dist[key] < 0
        key, c, parent = key[new], c[new], parent[new]
        if not len(key):
            continue
        order = np.lexsort((parent, c, key))
        key, c = key[order], c[order]
        first = np.concatenate([[True], key[1:] != key[:-1]])
        key, c = key[first], c[first]
        dist[key], count[key] = now, c
        node = key % n
        many = start[node + 1] - start[node]
        arc = np.repeat(start[node] - np.concatenate([[0], np.cumsum(many)[:-1]]), many) + np.arange(many.sum())
        far, source = np.repeat(key - node, many) + to[arc], np.repeat(node, many)
        arrived = np.repeat(c, many) + 1
        arrived = np.where(arrived >= limits[arc], 0, arrived)
        left = np.flatnonzero(dist[far] < 0)
        left = left[np.argsort(length[arc[left]], kind="stable")]
        steps = length[arc[left]]
        edges = np.flatnonzero(np.concatenate([[True], steps[1:] != steps[:-1]])) if len(left) else np.zeros(0, dtype=int)
        for lo, hi in zip(edges.tolist(), [*edges[1:].tolist(), len(left)]):
            day, own = now + int(steps[lo]), left[lo:hi]
            if day not in waiting:
                waiting[day] = []
                heappush(days, day)
            waiting[day].append((far[own], arrived[own], source[own]))
    return dist.reshape(pois, n), count.reshape(pois, n)


def ball(g: Compact, seeds: list[tuple[int, int]], radius: float) -> dict[int, int]:
    """Distance by node of everything within ``radius`` (inclusive)."""
    heap = [(d, n) for n, d in seeds if d <= radius]
    heap.sort()
    out: dict[int, int] = {}
    while heap:
        d, n = heappop(heap)
        if n in out:
            continue
        out[n] = d
        for k in range(g.start[n], g.start[n + 1]):
            far = d + g.length[k]
            if far <= radius and g.to[k] not in out:
                heappush(heap, (far, g.to[k]))
    return out


def reached(g: Compact, nodes: np.ndarray, dist: np.ndarray, radius: float) -> np.ndarray:
    """The nodes, in order, of which any of ``nodes`` with its ``dist`` is within ``radius`` (inclusive); a search in arrays."""
    start, to, length = g.arrays["start"], g.arrays["to"], g.arrays["length"]
    done = np.zeros(len(g.ids), dtype=bool)
    days = Days()
    days.add(np.asarray(dist, dtype=np.int64), np.asarray(nodes, dtype=np.int64))
    out = [np.zeros(0, dtype=np.int64)]
    for now, node in days:
        if now > radius:
            break
        node = np.unique(node[~done[node]])
        done[node] = True
        out.append(node)
        _, j = spread(start[node], start[node + 1])
        far, day = to[j].astype(np.int64), now + length[j].astype(np.int64)
        left = ~done[far] & (day <= radius)
        days.add(day[left], far[left])
    return np.sort(np.concatenate(out))


class Lists:
    """What each node offers, (poi, distance from the node) in order of distance, as arrays: a few bytes an entry."""

    def __init__(self, node: np.ndarray, poi: np.ndarray, dist: np.ndarray, nodes: int, group: np.ndarray | None = None):
        order = np.lexsort((poi, dist, node))
        order = order[np.searchsorted(node[order], 0) :]  # entries of no node come first
        self.poi, self.dist = poi[order].astype(np.int64), dist[order].astype(np.int64)
        self.start = np.searchsorted(node[order], np.arange(nodes + 1))
        self.group = np.zeros(len(order), dtype=np.int32) if group is None else group[order].astype(np.int32)
        self.parts: dict[int, Lists] = {}

    def get(self, node: int, default=()) -> Iterable[tuple[int, int]]:
        lo, hi = self.start[node], self.start[node + 1]
        return zip(self.poi[lo:hi].tolist(), self.dist[lo:hi].tolist()) if lo < hi else default

    def of(self, group: int) -> Lists:
        """What is of one group."""
        if not self.group.any():
            return self
        if group not in self.parts:
            mine = self.group == group
            node = np.repeat(np.arange(len(self.start) - 1), np.diff(self.start))[mine]
            self.parts[group] = Lists(node, self.poi[mine], self.dist[mine], len(self.start) - 1)
        return self.parts[group]


def balls(g: Compact, nodes: np.ndarray, radius: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row, node, dist) of everything within each node's own radius (inclusive), all nodes at once."""
    widest = float(radius.max())
    inside = reached(g, nodes, np.zeros(len(nodes), dtype=np.int64), widest)
    start, to, arc = g.within(inside)
    length, n = g.arrays["length"][arc].astype(np.int64), len(inside)
    done = np.zeros(len(nodes) * n, dtype=bool)
    days = Days()
    days.add(np.zeros(len(nodes), dtype=np.int64), np.arange(len(nodes)) * n + np.searchsorted(inside, nodes))
    out = []
    for now, key in days:
        key = np.unique(key[~done[key]])
        done[key] = True
        out.append((key, np.full(len(key), now)))
        here = key % n
        i, j = spread(start[here], start[here + 1])
        far = (key - here)[i] + to[j]
        left = ~done[far] & (now + length[j] <= radius[far // n])
        days.add(now + length[j][left], far[left])
    key, dist = (np.concatenate(x) for x in zip(*out))
    return key // n, inside[key % n], dist


def nearest_offers(g: Compact, nodes: np.ndarray, radius: np.ndarray, asked: tuple[np.ndarray, ...], offers: Lists, groups: int = 1) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(number asked, poi, dist): the k least of what is offered within each node's radius, ties by id.

    ``asked`` are arrays (row of ``nodes``, group, k).
    """
    row, node, dist = balls(g, nodes, radius)
    number = np.full((len(nodes), groups), -1, dtype=np.int64)
    number[asked[0], asked[1]] = np.arange(len(asked[0]))
    many = asked[2]
    # What is near gives a bound of the k-th least of most, so that little of the rest is sorted.
    near = dist * 3 <= radius[row]
    ask, poi, far = _asked_offers(row[near], node[near], dist[near], number, offers)
    ask, poi, far = _least(ask, poi, far, many)
    bound = np.full(len(many), np.iinfo(np.int64).max)
    last = np.flatnonzero(np.arange(len(ask)) - np.searchsorted(ask, ask) == many[ask] - 1)
    bound[ask[last]] = far[last]
    rest = _asked_offers(row[~near], node[~near], dist[~near], number, offers)
    within = rest[2] <= bound[rest[0]]
    return _least(*(np.concatenate([x, y[within]]) for x, y in zip((ask, poi, far), rest)), many)


def _asked_offers(row: np.ndarray, node: np.ndarray, dist: np.ndarray, number: np.ndarray, offers: Lists) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    i, j = spread(offers.start[node], offers.start[node + 1])
    ask = number[row[i], offers.group[j]]
    wanted = ask >= 0
    i, j = i[wanted], j[wanted]
    return ask[wanted], offers.poi[j], dist[i] + offers.dist[j]


def _least(ask: np.ndarray, poi: np.ndarray, far: np.ndarray, many: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The least of each (ask, poi), and of these the ``many[ask]`` least."""
    order = np.lexsort((far, poi, ask))
    ask, poi, far = ask[order], poi[order], far[order]
    first = np.ones(len(ask), dtype=bool)
    first[1:] = (ask[1:] != ask[:-1]) | (poi[1:] != poi[:-1])
    ask, poi, far = ask[first], poi[first], far[first]
    order = np.lexsort((poi, far, ask))
    ask, poi, far = ask[order], poi[order], far[order]
    best = np.arange(len(ask)) - np.searchsorted(ask, ask) < many[ask]
    return ask[best], poi[best], far[best]


class Best:
    """The least bound of each POI, and the k-th least of them all."""

    def __init__(self, k: int):
        self.k, self.bound = k, {}
        self._kth: float | None = None

    def offer(self, poi: int, dist: int) -> None:
        if dist < self.bound.get(poi, 1 << 62):
            self.bound[poi] = dist
            self._kth = None

    def kth(self) -> float:
        if self._kth is None:
            self._kth = sorted(self.bound.values())[self.k - 1] if len(self.bound) >= self.k else float("inf")
        return self._kth

    def answer(self) -> list[tuple[int, int]]:
        return sorted((d, p) for p, d in self.bound.items())[: self.k]


def expand_query(g: Compact, seeds: list[tuple[int, int]], direct: list[tuple[int, int]], offers: Lists, k: int, radius: float, slack: int = 0, on_reach: bool = False) -> tuple[list[tuple[int, int]], int]:
    """k best (dist, poi) and the number of nodes settled.

    ``offers[node]`` are (poi, distance from the node), the nearest first: those beyond the k-th bound are left.  The search ends beyond ``radius`` or once the frontier
    is beyond the k-th bound less ``slack`` (an equal distance may still bring a smaller id); with ``on_reach`` offers count when a node is first reached.
    """
    best = Best(k)
    for poi, d in direct:
        best.offer(poi, d)
    heap = [(d, n) for n, d in seeds]
    heap.sort()
    if on_reach:
        for d, n in heap:
            for poi, more in offers.get(n, ()):
                best.offer(poi, d + more)
    done: set[int] = set()
    while heap:
        d, n = heappop(heap)
        if n in done:
            continue
        if d > radius or d > best.kth() - slack:
            break
        done.add(n)
        kth = best.kth()
        for poi, more in offers.get(n, ()):
            if d + more > kth:
                break
            best.offer(poi, d + more)
        for e in range(g.start[n], g.start[n + 1]):
            to = g.to[e]
            if to not in done:
                far = d + g.length[e]
                heappush(heap, (far, to))
                if on_reach:
                    for poi, more in offers.get(to, ()):
                        best.offer(poi, far + more)
    return best.answer(), len(done)


NEAREST_MARKS = 4  # landmarks that bound the distances of one pair, those that bound its own best


def distances(g: Compact, source: int) -> list[int]:
    """Distance of every node from one; -1 where none is."""
    out = [-1] * len(g.ids)
    heap = [(0, source)]
    while heap:
        d, n = heappop(heap)
        if out[n] >= 0:
            continue
        out[n] = d
        for k in range(g.start[n], g.start[n + 1]):
            if out[g.to[k]] < 0:
                heappush(heap, (d + g.length[k], g.to[k]))
    return out


def landmarks(g: Compact, most: int = 8) -> list[array]:
    """Distances from up to ``most`` nodes, each the farthest from those before, parts that none reaches first."""
    if not len(g.ids):
        return []
    found: list[array] = []
    near = np.asarray(distances(g, 0))
    for _ in range(most):
        lost = np.flatnonzero(near < 0)
        source = int(lost[0]) if len(lost) and found else int(near.argmax())
        if found and near[source] == 0:
            break
        one = np.asarray(distances(g, source))
        near = one if not found else np.where(near < 0, one, np.where(one < 0, near, np.minimum(near, one)))
        found.append(array("q", one.tolist()))
    return found


def two_sided(g: Compact, left: list[tuple[int, int]], right: list[tuple[int, int]], direct: int | None, marks: list[array] = ()) -> tuple[int | None, int]:
    """Distance of two positions by searches from both, and the nodes settled.

    ``marks``: distances from landmarks.  By the triangle inequality they bound how far a node is from either position; half the difference of
    the bounds shifts the lengths alike for both sides, so that arcs on the way become short and none gets negative.
    """
    ways = []
    for m in marks:  # those that reach both: their distances, and how far each position is from them at most and at least
        ends = [[(m[n] + d, m[n] - d) for n, d in side if m[n] >= 0] for side in (left, right)]
        if all(ends):
            ways.append((m, *[f(e[i] for e in side) for side in ends for i, f in ((0, min), (1, max))]))
    ways = sorted(ways, key=lambda w: -max(w[2] - w[3], w[4] - w[1]))[:NEAREST_MARKS]

    def potential(n: int) -> int:
        r = s = 0
        for m, high_s, low_s, high_r, low_r in ways:
            at = m[n]
            if at - high_r > r:
                r = at - high_r
            elif low_r - at > r:
                r = low_r - at
            if at - high_s > s:
                s = at - high_s
            elif low_s - at > s:
                s = low_s - at
        return r - s

    # Keys are twice the distance, plus the potential on the left and less it on the right; deeper nodes first among equals.
    held: dict[int, int] = {}
    heaps: list[list[tuple[int, int, int]]] = [[], []]
    seen: list[dict[int, int]] = [{}, {}]
    for side, start, sign in ((0, left, 1), (1, right, -1)):
        for n, d in start:
            if d < seen[side].get(n, 1 << 62):
                seen[side][n] = d
                held[n] = potential(n)
                heappush(heaps[side], (2 * d + sign * held[n], -d, n))
    done: list[set[int]] = [set(), set()]
    best = direct if direct is not None else 1 << 62
    for n, d in seen[0].items():
        if n in seen[1]:
            best = min(best, d + seen[1][n])
    while heaps[0] and heaps[1] and heaps[0][0][0] + heaps[1][0][0] < 2 * best:
        side = 0 if len(done[0]) <= len(done[1]) else 1
        _, d, n = heappop(heaps[side])
        if n in done[side] or -d > seen[side][n]:
            continue
        d = -d
        done[side].add(n)
        sign = 1 - 2 * side
        for e in range(g.start[n], g.start[n + 1]):
            to, far = g.to[e], d + g.length[e]
            if far < seen[side].get(to, 1 << 62):
                seen[side][to] = far
                p = held.get(to)
                if p is None:
                    p = held[to] = potential(to)
                heappush(heaps[side], (2 * far + sign * p, -far, to))
                if to in seen[1 - side]:
                    best = min(best, far + seen[1 - side][to])
    return (best if best < 1 << 62 else None), len(done[0]) + len(done[1])
