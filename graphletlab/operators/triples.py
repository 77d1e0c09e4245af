"""Connected sets of three in tasks over lists: each set comes out once, at its first vertex in an order, and no set is shuffled. Sets of four
are counted beside them: what a fourth vertex makes of a set of three depends on which of the three it is tied to.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from graphletlab.operators.compact import over_lists
from graphletlab.operators.graph import Graph
from graphletlab.operators.local_peel import Lists
from graphletlab.operators.orders import TooLarge
from graphletlab.operators.pass_model import MODEL_EDGES
from graphletlab.session import write_scratch

#: Tasks among which first vertices are dealt, neighbours of neighbours that a step looks at, and marks that it keeps (a byte or four each).
TASKS, STEP, MARKS = 12, 1 << 20, 1 << 23
#: Neighbours of a centre, and columns of what those are tied to, that a product of matrices takes.
ROWS, COLUMNS = 1024, 4096


@dataclass
class Step:
    """What some first vertices have. arcs: (root, x, places of their lists' later neighbours); ends: sets root-x-y where y is no neighbour of the root;
    closed: each pair x, y of the root's later neighbours that are tied, both ways. Arcs are named by their places in root and x."""

    root: np.ndarray
    x: np.ndarray
    later: np.ndarray  # neighbours of x after the root, the root itself among them
    ends: tuple[np.ndarray, np.ndarray]  # arc, y
    closed: tuple[np.ndarray, np.ndarray]  # arc of x, arc of y
    size: np.ndarray  # arcs of the arc's root
    first: np.ndarray  # the first of them


def steps(lists: Lists, rank: np.ndarray, roots: np.ndarray) -> Iterator[Step]:
    """All connected sets of three whose first vertex by rank is among roots."""
    degrees, most = lists.degrees(), max(1, MARKS // max(1, lists.n))
    place = np.full((most, lists.n), -1, np.int32)
    work = np.zeros(len(roots), np.int64)  # neighbours of neighbours, more than are later
    for run, own, to in lists.rows(roots):
        work[run] = np.bincount(own, weights=degrees[to], minlength=run.stop - run.start).astype(np.int64)
    sums, at = np.cumsum(work), 0
    while at < len(roots):
        end = min(at + most, max(at + 1, int(np.searchsorted(sums, (sums[at - 1] if at else 0) + STEP, "right"))), len(roots))
        here, at = roots[at:end], end
        owns, xs = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
        for run, own, to in lists.rows(here):
            later = rank[to] > rank[here[run]][own]
            owns.append(own[later] + run.start)
            xs.append(to[later])
        own, x = np.concatenate(owns), np.concatenate(xs).astype(np.int64)
        if not len(x):
            continue
        count = np.bincount(own, minlength=len(here))
        first = np.cumsum(count) - count
        place[own, x] = np.arange(len(x))
        after, ends, closed = np.zeros(len(x), np.int64), [], []
        for run, arc, y in lists.rows(x):
            arc = arc + run.start
            behind = rank[y] > rank[here[own[arc]]]
            arc, y = arc[behind], y[behind]
            after += np.bincount(arc, minlength=len(x))
            other = place[own[arc], y]
            tied = other >= 0
            closed.append((arc[tied], other[tied]))
            ends.append((arc[~tied], y[~tied]))
        place[own, x] = -1
        both = lambda parts: tuple(np.concatenate([p[i] for p in parts]) for i in (0, 1))
        yield Step(here[own], x, after + 1, both(ends), both(closed), count[own], first[own])


def open_pairs(s: Step) -> tuple[np.ndarray, np.ndarray]:
    """Arcs of x and y, once each: a root's later neighbours that aren't tied."""
    ahead = s.first + s.size - np.arange(len(s.x)) - 1  # arcs of the root behind this one
    a = np.repeat(np.arange(len(s.x)), ahead)
    start = np.cumsum(ahead) - ahead
    b = np.arange(len(a)) - start[a] + a + 1
    open_ = np.ones(len(a), bool)
    up = s.closed[0] < s.closed[1]
    open_[start[s.closed[0][up]] + s.closed[1][up] - s.closed[0][up] - 1] = False
    return a[open_], b[open_]


def _shares(g: Graph, work: Callable[[Lists, np.ndarray], Iterator[pa.RecordBatch]], schema: str) -> DataFrame:
    if g.m > MODEL_EDGES:
        raise TooLarge(f"{g.m} edges exceed the budget of {MODEL_EDGES}")
    vertices = write_scratch(g.vertices, "vertices")
    return reduce(DataFrame.union, [over_lists(g, vertices, lambda lists, t=t: work(lists, np.arange(t, lists.n, TASKS)), schema) for t in range(TASKS)])


def counts_by_smallest(g: Graph) -> DataFrame:
    """v, type, n: connected sets of three by their smallest id; v may have no row."""

    def work(lists: Lists, roots: np.ndarray) -> Iterator[pa.RecordBatch]:
        wedges, triangles = np.zeros(lists.n, np.int64), np.zeros(lists.n, np.int64)
        for s in steps(lists, np.arange(lists.n), roots):
            tied, ends = (np.bincount(s.root[arc], minlength=lists.n) for arc in (s.closed[0], s.ends[0]))
            own = np.bincount(s.root, minlength=lists.n)
            triangles += tied // 2
            wedges += ends + own * (own - 1) // 2 - tied // 2
        for name, n in (("wedge", wedges), ("triangle", triangles)):
            v = np.flatnonzero(n)
            yield pa.RecordBatch.from_arrays([pa.array(lists.ids[v]), pa.array([name] * len(v), pa.string()), pa.array(n[v])], names=["v", "type", "n"])

    return _shares(g, work, "v bigint, type string, n bigint")


def growth_probabilities(g: Graph) -> DataFrame:
    """a < b < c and q: each connected set of three with the probability that growth from its first vertex, by degree and then the smaller id, makes it."""

    def work(lists: Lists, roots: np.ndarray) -> Iterator[pa.RecordBatch]:
        rank = np.empty(lists.n, np.int64)
        rank[np.lexsort((np.arange(lists.n), -lists.degrees()))] = np.arange(lists.n)
        for s in steps(lists, rank, roots):
            step = (1.0 / s.size, s.size + s.later - 2)  # to x from the root; edges of the cut then
            q = lambda arc, ways: step[0][arc] * ways / step[1][arc]
            up = s.closed[0] < s.closed[1]
            x, y = (c[up] for c in s.closed)
            for u, v, w, share in ((s.root[x], s.x[x], s.x[y], lambda: q(x, 2) + q(y, 2)), (s.root[s.ends[0]], s.x[s.ends[0]], s.ends[1], lambda: q(s.ends[0], 1))):
                yield from _rows(lists, u, v, w, share())
            x, y = open_pairs(s)
            yield from _rows(lists, s.root[x], s.x[x], s.x[y], q(x, 1) + q(y, 1))

    return _shares(g, work, "a bigint, b bigint, c bigint, q double")


def _rows(lists: Lists, u: np.ndarray, v: np.ndarray, w: np.ndarray, q: np.ndarray, most: int = 1 << 17) -> Iterator[pa.RecordBatch]:
    for at in range(0, len(u), most):
        x, y, z = (part[at : at + most] for part in (u, v, w))
        low, high = np.minimum(np.minimum(x, y), z), np.maximum(np.maximum(x, y), z)
        ids = (lists.ids[p] for p in (low, x + y + z - low - high, high))
        yield pa.RecordBatch.from_arrays([*(pa.array(i) for i in ids), pa.array(q[at : at + most])], names=["a", "b", "c", "q"])


#: Sums over sets of three, a centre and two of its neighbours, of the fourth vertices that make each type; open: the two aren't tied.
FOURS = ("open_claw", "open_path", "open_paw", "open_cycle", "open_diamond", "closed_paw", "closed_diamond", "closed_clique")
#: How often a set of each type is counted so: its sets of three, those that are triangles once at each of their vertices.
SEEN = {"claw": {"open_claw": 3}, "path": {"open_path": 2}, "paw": {"open_paw": 2, "closed_paw": 3}, "cycle": {"open_cycle": 4}, "diamond": {"open_diamond": 2, "closed_diamond": 6}, "clique": {"closed_clique": 12}}


def _overlaps(lists: Lists, inside: np.ndarray, i: np.ndarray, j: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """For pairs of i and j: neighbours that both have; those of them that are flagged inside; whether the pair is tied. And flagged neighbours of each of i and of j."""

    def arcs(which: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        parts = [(own + run.start, to) for run, own, to in lists.rows(which)]
        return tuple(np.concatenate([p[k] for p in parts]) for k in (0, 1))

    (own_i, to_i), (own_j, to_j) = arcs(i), arcs(j)
    place = np.full(lists.n, -1, np.int32)
    place[j] = np.arange(len(j))
    at, tied = place[to_i], np.zeros((len(i), len(j)), np.int64)
    tied[own_i[at >= 0], at[at >= 0]] = 1
    own = [np.bincount(o[inside[t]], minlength=len(x)) for o, t, x in ((own_i, to_i, i), (own_j, to_j, j))]
    some = np.zeros(lists.n, bool)
    some[to_i] = True
    both = np.zeros((2, len(i), len(j)), np.int64)
    for k, flagged in enumerate((some & inside, some & ~inside)):
        columns = np.flatnonzero(flagged)
        for start in range(0, len(columns), COLUMNS):
            here = columns[start : start + COLUMNS]
            place[:] = -1
            place[here] = np.arange(len(here))
            x, y = (np.zeros((len(v), len(here)), np.float32) for v in (i, j))
            for m, o, t in ((x, own_i, to_i), (y, own_j, to_j)):
                c = place[t]
                m[o[c >= 0], c[c >= 0]] = 1
            both[k] += (x @ y.T).astype(np.int64)  # numbers of columns, which 24 bits hold
    return both[0] + both[1], both[0], tied, *own


def fours_by_type(g: Graph) -> dict[str, int]:
    """Connected sets of four by type: every connected set of three is walked, and its fourth vertices are counted by which of the three they are tied to."""

    def work(lists: Lists, centres: np.ndarray) -> Iterator[pa.RecordBatch]:
        degrees, sums, inside = lists.degrees(), dict.fromkeys(FOURS, 0), np.zeros(lists.n, bool)
        for centre in centres.tolist():
            near = lists.near(centre).astype(np.int64)
            inside[near] = True
            parts = [near[at : at + ROWS] for at in range(0, len(near), ROWS)] if len(near) > 1 else []
            for number, i in enumerate(parts):
                for j in parts[number:]:
                    with_both, all_three, tied, own_i, own_j = _overlaps(lists, inside, i, j)
                    # beside a, the centre and c: tied to two of them or three, then to one alone
                    first, last, ends = own_i[:, None] - tied, own_j[None, :] - tied, with_both - 1
                    two = first + last + ends - 3 * all_three
                    a = degrees[i][:, None] - 1 - tied - first - ends + all_three
                    c = degrees[j][None, :] - 1 - tied - last - ends + all_three
                    b = len(near) - 2 - first - last + all_three
                    pairs = np.triu(np.ones(tied.shape, bool), 1) if i is j else np.ones(tied.shape, bool)
                    closed, open_ = pairs & (tied > 0), pairs & (tied == 0)
                    for name, x in (("claw", b), ("path", a + c), ("paw", two - ends + all_three), ("cycle", ends - all_three), ("diamond", all_three)):
                        sums[f"open_{name}"] += int(x[open_].sum())
                    for name, x in (("paw", a + b + c), ("diamond", two), ("clique", all_three)):
                        sums[f"closed_{name}"] += int(x[closed].sum())
            inside[near] = False
        yield pa.RecordBatch.from_arrays([pa.array([sums[x]], pa.int64()) for x in FOURS], names=list(FOURS))

    rows = _shares(g, work, ", ".join(f"{x} bigint" for x in FOURS)).collect()  # a row a task
    out = {}
    for name, seen in SEEN.items():
        found = {divmod(sum(r[x] for r in rows), times) for x, times in seen.items()}
        if len(found) > 1 or next(iter(found))[1]:
            raise ArithmeticError(f"{name}: its sets of three disagree: {found}")
        out[name] = next(iter(found))[0]
    return out
