"""Peeling in one task, for graphs or levels that fit a stated budget of edges."""

from __future__ import annotations

import heapq
from array import array
from bisect import bisect_left, bisect_right
from collections.abc import Iterator

import numpy as np

from graphletlab.functions.digests import first_48

#: Neighbours that a step over many lists looks at together.
CHUNK = 1 << 21


class Lists:
    """Each vertex's neighbours, by their places in ids: to[start[i]:start[i + 1]]."""

    ids: np.ndarray
    start: np.ndarray
    to: np.ndarray
    n: int
    #: Whether lists of what has gone are dead weight.
    shrinks = True

    @property
    def arcs(self) -> int:
        """Edges, counted at both ends."""
        return len(self.to)

    def near(self, i: int) -> np.ndarray:
        return self.to[self.start[i] : self.start[i + 1]]

    def degrees(self) -> np.ndarray:
        return np.diff(self.start)

    def rows(self, which: np.ndarray, most: int = CHUNK) -> Iterator[tuple[slice, np.ndarray, np.ndarray]]:
        """Runs of `which`: the run as a slice, for each neighbour the place in the run of the vertex whose it is, and the neighbours. A list longer than most stands alone."""
        sums = np.cumsum(self.start[which + 1] - self.start[which])
        at, before = 0, 0
        while at < len(which):
            end = max(at + 1, int(np.searchsorted(sums, before + most, "right")))
            low = self.start[which[at:end]]
            n = self.start[which[at:end] + 1] - low
            own = np.repeat(np.arange(end - at), n)
            if (low[1:] == low[:-1] + n[:-1]).all():  # lists that lie in a row
                yield slice(at, end), own, self.to[low[0] : low[0] + len(own)]
            else:
                yield slice(at, end), own, self.to[np.repeat(low - np.cumsum(n) + n, n) + np.arange(len(own))]
            at, before = end, int(sums[end - 1])

    def less(self, degree: np.ndarray, gone: np.ndarray) -> None:
        """Takes from each vertex's degree its neighbours among `gone`."""
        for _, _, to in self.rows(gone):
            if len(to) < self.n // 8:
                np.subtract.at(degree, to, 1)
            else:
                degree -= np.bincount(to, minlength=self.n)

    def closed(self, placed: np.ndarray) -> Iterator[tuple[slice, np.ndarray]]:
        """Runs of `placed`, and how many neighbours of each vertex stand before it there."""
        place = np.full(self.n, len(placed), np.int64)
        place[placed] = np.arange(len(placed))
        for run, own, to in self.rows(placed):
            yield run, np.bincount(own[place[to] < place[placed[run]][own]], minlength=run.stop - run.start)

    def alike(self, which: np.ndarray, group: np.ndarray) -> np.ndarray:
        """How many neighbours of each of `which` are in `which` and in the same group (from 0)."""
        groups, out = np.full(self.n, -1, np.int32), np.zeros(len(which), np.int64)
        groups[which] = group
        for run, own, to in self.rows(which):
            out[run] = np.bincount(own[groups[to] == group[run][own]], minlength=run.stop - run.start)
        return out

    def later_counts(self, rank: np.ndarray) -> np.ndarray:
        """Neighbours of each vertex that come after it."""
        d = np.zeros(self.n, np.int64)
        for run, own, to in self.rows(np.arange(self.n)):
            d[run] = np.bincount(own[rank[to] > rank[run][own]], minlength=run.stop - run.start)
        return d

    def by_rank(self, rank: np.ndarray, order: np.ndarray) -> "Near":
        return Near(self, rank, order)

    def inside(self, which: np.ndarray) -> "Lists":
        """What the vertices `which` (ascending) have among them, under their ids."""
        place = np.full(self.n, -1, np.int32)
        place[which] = np.arange(len(which), dtype=np.int32)
        parts, count = [np.zeros(0, np.int32)], np.zeros(len(which), np.int64)
        for run, own, to in self.rows(which):
            new = place[to]
            kept = new >= 0
            parts.append(new[kept])
            count[run] = np.bincount(own[kept], minlength=run.stop - run.start)
        out = Lists()
        out.ids, out.n, out.to, out.start = self.ids[which], len(which), np.concatenate(parts), np.concatenate([[0], np.cumsum(count)])
        return out


class Near:
    """Neighbours by rank, latest first; vertices are named by their ranks, and each one's list is sorted when it is asked for."""

    def __init__(self, lists: Lists, rank: np.ndarray, order: np.ndarray):
        self.lists, self.rank, self.order = lists, rank, order

    def of(self, v: int) -> array:
        """Ranks below zero."""
        return array("i", np.sort(-self.rank[self.lists.near(self.order[v])]).tobytes())

    def size(self, own: array) -> int:
        """Numbers that are held for it."""
        return len(own)

    def later(self, own: array, v: int) -> int:
        """Neighbours at v or after it."""
        return bisect_right(own, -v)

    def pick(self, own: array, x: int) -> int:
        """The neighbour with x later ones."""
        return -own[x]

    def has(self, own: array, v: int) -> bool:
        return (p := bisect_left(own, -v)) < len(own) and own[p] == -v


class Adjacency(Lists):
    """Sorted lists of neighbours by vertex, from canonical edges."""

    def __init__(self, src: np.ndarray, dst: np.ndarray, ids: np.ndarray | None = None):
        a, b = np.concatenate([src, dst]), np.concatenate([dst, src])
        self.ids = np.unique(a if ids is None else np.concatenate([a, ids]))
        a, b = np.searchsorted(self.ids, a), np.searchsorted(self.ids, b)
        order = np.lexsort((b, a))
        self.to = b[order]
        self.start = np.searchsorted(a[order], np.arange(len(self.ids) + 1))
        self.n = len(self.ids)


def first_apart(adj: Lists, level: np.ndarray) -> np.ndarray:
    """Of a level (ascending), the vertices that are left if each one, in turn, drops its neighbours behind it."""
    waiting = np.zeros(adj.n, bool)
    waiting[level] = True
    taken = []
    for _ in range(32):
        if len(level) <= 64:
            break
        free = np.ones(len(level), bool)  # no neighbour waits before it
        for run, own, to in adj.rows(level):
            free[run.start + own[waiting[to] & (to < level[run][own])]] = False
        taken.append(level[free])
        waiting[taken[-1]] = False
        for _, _, to in adj.rows(taken[-1]):
            waiting[to] = False
        level = level[waiting[level]]
    for i in level.tolist():
        if waiting[i]:
            taken.append(np.array([i]))
            waiting[adj.near(i)] = False
    return np.sort(np.concatenate(taken))


def exact_places(adj: Lists, outside: np.ndarray | None = None, floor: float = 0.0) -> tuple[np.ndarray, np.ndarray]:
    """Places of vertices in the order that takes one of largest degree, ties to the smaller id, while that is at least floor, and their degrees when taken.

    A level at a time: no degree rises, so the vertices of the largest degree go in the order of their ids, each but those that one before
    it has brought down. outside: neighbours of each vertex that aren't in adj and stay.
    """
    deg = adj.degrees() + (0 if outside is None else outside)
    left, places, degrees = np.arange(adj.n), [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
    while len(left):
        own = deg[left]
        top = int(own.max())
        if top < floor:
            break
        level = left[own == top]
        taken = first_apart(adj, level) if top else level
        places.append(taken)
        degrees.append(np.full(len(taken), top, np.int64))
        if not top:
            break
        adj.less(deg, taken)
        deg[taken] = -1
        left = left[deg[left] >= 0]
        deg[taken] = 0
    return np.concatenate(places), np.concatenate(degrees)


def exact(adj: Lists, outside: np.ndarray | None = None, floor: float = 0.0) -> list[tuple[int, int]]:
    """(vertex, degree when taken), as exact_places()."""
    places, degrees = exact_places(adj, outside, floor)
    return list(zip(adj.ids[places].tolist(), degrees.tolist()))


def groups_of(vertices: np.ndarray, seed: int, rnd: int, call: int, groups: int) -> np.ndarray:
    """The batches that vertices are dealt into; the same rule as the distributed one's."""
    return (first_48(f"{seed}:group:{rnd}:{call}:", vertices) % groups).astype(np.int32)


def shave_places(adj: Lists, deg: np.ndarray, level: np.ndarray, delta: int, seed: int, rnd: int, params: dict, early_drop: bool = False) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, int]:
    """Empties a level: places, calls, batches and degrees of the vertices taken, and the number of calls. deg changes with it.

    early_drop: a call first drops the vertices that earlier batches have brought below the level."""
    need, most = delta / (1 + params["alpha"]) - 1e-9, delta / (1 + params["beta"]) + 1e-9
    inside, out, call = np.sort(level), [(np.zeros(0, np.int64),) * 4], 0
    while len(inside):
        own_batch = groups_of(adj.ids[inside], seed, rnd, call, params["groups"])
        quiet = adj.alike(inside, own_batch) <= most
        for b in range(params["groups"]):
            dealt = inside[quiet & (own_batch == b)]
            take = dealt[deg[dealt] >= need]
            out.append((take, np.full(len(take), call), np.full(len(take), b), deg[take]))
            adj.less(deg, take)
        inside = inside[~quiet]
        if early_drop:
            inside = inside[deg[inside] >= need]
        call += 1
    return *(np.concatenate(x) for x in zip(*out)), call


def shave_level(adj: Lists, deg: np.ndarray, level: np.ndarray, delta: int, seed: int, rnd: int, params: dict, early_drop: bool = False) -> tuple[list[tuple[int, int, int, int]], int]:
    """Rows (vertex index, call, batch, degree when taken) and the number of calls, as shave_places()."""
    *columns, calls = shave_places(adj, deg, level, delta, seed, rnd, params, early_drop)
    return list(zip(*(x.tolist() for x in columns))), calls


def batched(adj: Lists, seed: int, params: dict, first_round: int = 0) -> tuple[list[tuple[int, int, int, int, int]], int, int, int]:
    """Rows (id, round, call, batch, delta) of all vertices; rounds, calls, passes."""
    deg, alive = adj.degrees().astype(np.int64), np.ones(adj.n, bool)
    rows, rnd, calls, passes = [], first_round, 0, 0
    while alive.any():
        delta = int(deg[alive].max())
        if delta == 0:  # what is left has no edge, and any order of it serves
            rows += [(int(adj.ids[i]), rnd, 0, 0, 0) for i in np.flatnonzero(alive)]
            return rows, rnd + 1 - first_round, calls, passes + 1
        level = np.flatnonzero(alive & (deg >= delta / (1 + params["alpha"]) - 1e-9))
        taken, call, batch, _, c = shave_places(adj, deg, level, delta, seed, rnd, params)
        rows += [(v, rnd, k, b, delta) for v, k, b in zip(adj.ids[taken].tolist(), call.tolist(), batch.tolist())]
        alive[taken] = False
        deg[~alive] = 0
        calls, passes, rnd = calls + c, passes + 1 + c * (1 + params["groups"]), rnd + 1
    return rows, rnd - first_round, calls, passes


def core(adj: Adjacency) -> list[tuple[int, int]]:
    """(vertex, core number) by repeated removal of a vertex of least degree, ties to the smaller id."""
    deg, alive, heap, out, level = adj.degrees().copy(), np.ones(adj.n, bool), [], [], 0
    heap = [(int(d), i) for i, d in enumerate(deg)]
    heapq.heapify(heap)
    while heap:
        d, i = heapq.heappop(heap)
        if not alive[i] or d != deg[i]:
            continue
        level, alive[i] = max(level, d), False
        out.append((int(adj.ids[i]), level))
        for j in adj.near(i):
            if alive[j]:
                deg[j] -= 1
                heapq.heappush(heap, (int(deg[j]), int(j)))
    return out
