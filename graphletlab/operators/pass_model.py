"""The experiments' machine, in one task: what orders within a memory budget and trials cost in passes and words.

Orders and trials follow the same rules as over tables; here a whole run on a graph that fits a task is one task, so that many settings
of a measure can be run side by side. Passes are those of the model: a machine that keeps state by vertex and, at
most, a budget of edges, and reads all others in order.
"""

from __future__ import annotations

import math
import random
import time
from bisect import bisect_right
from collections.abc import Iterator
from dataclasses import dataclass
from functools import reduce
from itertools import accumulate

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from graphletlab.functions.growth import growth_probability
from graphletlab.operators import local_peel
from graphletlab.operators.bit_lists import BitRows, over_bit_lists
from graphletlab.operators.compact import lists_of, over_lists
from graphletlab.operators.graph import Graph
from graphletlab.operators.local_peel import Lists
from graphletlab.operators.orders import TooLarge
from graphletlab.plans.ledger import acceptance_constant, peel_params

#: Edges of a graph that the tasks of a run hold together, and of the largest that one task takes.
TOGETHER, MODEL_EDGES = 45_000_000, 100_000_000
#: Bytes of a graph in rows of bits that the tasks of a run hold together.
BITS_TOGETHER = 1_000_000_000
#: Neighbours that trials keep sorted.
KEPT = 30_000_000


@dataclass
class Run:
    """An order, and what it took: rounds, calls of the inner step, passes, and the most edges held at once."""

    order: list[int] | np.ndarray
    rounds: int = 0
    calls: int = 0
    passes: int = 0
    edges: int = 0


class _Left:
    """What is left of a graph: its lists, degrees, and which vertices still stand."""

    def __init__(self, lists: Lists):
        self.lists, self.deg, self.alive, self.at = lists, lists.degrees(), np.ones(lists.n, bool), np.arange(lists.n)
        self.order, self.m = [np.zeros(0, np.int64)], lists.arcs // 2

    def take(self, places: np.ndarray, counted: bool = False) -> None:
        """counted: the degrees know already."""
        self.order.append(self.at[places])
        self.alive[places] = False
        if not counted:
            self.lists.less(self.deg, places)
        self.deg[~self.alive] = 0
        self.m = int(self.deg.sum()) // 2
        if self.lists.shrinks and 4 * self.m < self.lists.arcs:  # lists of what has gone are dead weight
            stay = np.flatnonzero(self.alive)
            self.lists, self.deg, self.at, self.alive = self.lists.inside(stay), self.deg[stay], self.at[stay], np.ones(len(stay), bool)


def _prefix(left: _Left, placed: np.ndarray, budget: int) -> int:
    """How many leading ones of placed have at most budget edges among them, less than all."""
    total = 0
    for run, count in left.lists.closed(placed):
        closed = total + np.cumsum(count)
        if closed[-1] > budget:
            return run.start + int(np.searchsorted(closed, budget, "right"))
        total = int(closed[-1])
    raise ValueError("all fit")


def budgeted_over(lists: Lists, eps: float, budget: int) -> Run:
    """Rounds of three passes: degrees, edges inside each prefix by degree, the edges of the largest prefix that fits. The order has places."""
    run, left = Run([]), _Left(lists)
    while left.alive.any():
        run.passes, run.rounds = run.passes + 1, run.rounds + 1
        here = np.flatnonzero(left.alive)
        if left.m <= budget:
            chosen, outside = here, 0
            run.passes += left.m > 0
        else:
            placed = here[np.lexsort((here, -left.deg[here]))]
            cut = _prefix(left, placed, budget)
            chosen, outside = np.sort(placed[:cut]), int(left.deg[placed[cut]])
            run.passes += 2
        own = left.lists.inside(chosen)
        run.edges = max(run.edges, len(own.to) // 2)
        left.take(chosen[local_peel.exact_places(own, left.deg[chosen] - own.degrees(), outside / (1 + eps) - 1e-9 if outside else 0.0)[0]])
    run.order = np.concatenate(left.order)
    return run


def batched_over(lists: Lists, eps: float, seed: int, budget: int) -> Run:
    """A pass a round for degrees, and one for each call and each of its groups; once all that is left fits the budget, a last pass loads it. The order has places."""
    run, q, left = Run([]), peel_params(eps), _Left(lists)
    while left.alive.any():
        run.passes, run.rounds = run.passes + 1, run.rounds + 1
        if left.m <= budget:
            run.passes += left.m > 0
            run.edges = left.m
            here = np.flatnonzero(left.alive)
            left.take(here[local_peel.exact_places(left.lists.inside(here))[0]])
        else:
            delta = int(left.deg.max())
            taken, _, _, _, calls = local_peel.shave_places(left.lists, left.deg, np.flatnonzero(left.alive & (left.deg >= delta / (1 + q["alpha"]) - 1e-9)), delta, seed, run.rounds - 1, q)
            run.calls, run.passes = run.calls + calls, run.passes + calls * (1 + q["groups"])
            left.take(taken, counted=True)
    run.order = np.concatenate(left.order)
    return run


def budgeted(src: np.ndarray, dst: np.ndarray, ids: np.ndarray, eps: float, budget: int) -> Run:
    """budgeted_over() of edges in arrays; the order has ids."""
    lists = lists_of(src, dst, ids)
    run = budgeted_over(lists, eps, budget)
    run.order = lists.ids[run.order].tolist()
    return run


def batched(src: np.ndarray, dst: np.ndarray, ids: np.ndarray, eps: float, seed: int, budget: int) -> Run:
    """batched_over() of edges in arrays; the order has ids."""
    lists = lists_of(src, dst, ids)
    run = batched_over(lists, eps, seed, budget)
    run.order = lists.ids[run.order].tolist()
    return run


def reach(lists: Lists, rank: np.ndarray, roots: np.ndarray, k: int, most: int = 1 << 15) -> np.ndarray:
    """Which roots have k vertices in their component among those at or after them, from k-1 expansions; a root that has k is done."""
    out = np.zeros(len(roots), bool)
    for at in range(0, len(roots), most):
        own_roots = roots[at : at + most]
        seen = new = np.arange(len(own_roots)) * lists.n + own_roots
        for _ in range(k - 1):
            parts = [np.zeros(0, np.int64)]
            for run, own, to in lists.rows(new % lists.n):
                root = (new[run] // lists.n)[own]
                kept = rank[to] >= rank[own_roots[root]]
                parts.append(np.unique(root[kept] * lists.n + to[kept]))
            new = np.setdiff1d(np.concatenate(parts), seen)
            seen = np.concatenate([seen, new])
            done = np.bincount(seen // lists.n, minlength=len(own_roots)) >= k
            out[at : at + most] |= done
            seen, new = (x[~done[x // lists.n]] for x in (seen, new))
    return out


def weights_over(lists: Lists, order: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Each vertex's rank; ranks of the non-empty buckets, and their vertices' degrees among later ones."""
    rank = np.empty(lists.n, np.int32)
    rank[order] = np.arange(lists.n, dtype=np.int32)
    d = lists.later_counts(rank)[order]
    full = d >= k - 1
    few = np.flatnonzero((d > 0) & ~full)
    full[few] = reach(lists, rank, order[few], k)
    starts = np.flatnonzero(full)
    return rank, starts, d[starts]


def trials_over(lists: Lists, order: np.ndarray, k: int, eps: float, target: int, seed: int, most: int) -> tuple[int, int, int]:
    """Trials made, trials accepted, and the sum of weights, until so many are accepted. Vertices are named by their ranks."""
    rank, starts, d = weights_over(lists, order, k)
    if not len(starts):
        return 0, 0, 0
    if float(d.max()) ** (k - 1) * len(d) < 2**62:
        sums = np.cumsum(d ** (k - 1))
    else:
        sums = list(accumulate(x ** (k - 1) for x in d.tolist()))
    z, near, kept, size = int(sums[-1]), lists.by_rank(rank, order), {}, 0

    def near_of(v: int):
        nonlocal size
        if v not in kept:
            if size > KEPT:
                kept.clear()
                size = 0
            kept[v] = near.of(v)
            size += near.size(kept[v])
        return kept[v]

    draw, trials, accepted = random.Random(seed), 0, 0
    while accepted < target and trials < most:
        trials += 1
        v = int(starts[bisect_right(sums, draw.randrange(z))])
        s, lists_of_s = [v], [near_of(v)]
        counts = [near.later(lists_of_s[0], v)]
        while len(s) < k:  # a uniform arc out of the set's members, drawn again if it stays inside: uniform over the cut
            x = draw.randrange(sum(counts))
            for own, c in zip(lists_of_s, counts):
                if x < c:
                    w = near.pick(own, x)
                    break
                x -= c
            if w not in s:
                s.append(w)
                lists_of_s.append(near_of(w))
                counts.append(near.later(lists_of_s[-1], v))
        inside = [(x, y) for i, x in enumerate(s) for y in s[i + 1 :] if near.has(lists_of_s[i], y)]
        q = growth_probability(v, s, dict(zip(s, counts)), inside)
        accepted += draw.random() < 1 / (acceptance_constant(k, eps) * counts[0] ** (k - 1) * q)
    return trials, accepted, z


def trials_until(src: np.ndarray, dst: np.ndarray, order: list[int], k: int, eps: float, target: int, seed: int, most: int) -> tuple[int, int, int]:
    """trials_over() of edges in arrays and an order of ids."""
    lists = lists_of(src, dst, np.array(order, np.int64))
    return trials_over(lists, np.searchsorted(lists.ids, order), k, eps, target, seed, most)


@dataclass(frozen=True)
class Case:
    """A setting: the order (budgeted or batched), eps, the order's budget of edges; and, with a target, trials of size k."""

    method: str
    eps: float
    budget: int
    k: int = 4
    target: int = 0
    seed: int = 1
    most_trials: int = 1_000_000


RESULT = {"case": "int", "rounds": "bigint", "calls": "bigint", "passes": "bigint", "edges": "bigint", "trials": "bigint", "accepted": "bigint", "z": "double", "seconds": "double"}


def run_cases(g: Graph | BitRows, cases: list[Case], edge_budget: int = MODEL_EDGES) -> DataFrame:
    """RESULT, a row a case (its number). The graph's lists must fit a task; each task streams the edges in once and runs its share of the cases
    one after another. There are as many tasks as cases, or as the graph goes into TOGETHER, so that tasks side by side hold no more than that.
    A graph in rows of bits is held so, whatever edges it has, and is bounded by its vertices."""
    dense = isinstance(g, BitRows)
    if not dense and g.m > edge_budget:
        raise TooLarge(f"{g.m} edges exceed the budget of {edge_budget}")
    vertices = None if dense else g.with_degrees().vertices

    def share(numbers: list[int]):
        def work(lists: Lists) -> Iterator[pa.RecordBatch]:
            for i in numbers:
                began, case = time.time(), cases[i]
                run = budgeted_over(lists, case.eps, case.budget) if case.method == "budgeted" else batched_over(lists, case.eps, case.seed, case.budget)
                trials, accepted, z = trials_over(lists, run.order, case.k, case.eps, case.target, case.seed, case.most_trials) if case.target else (0, 0, 0)
                row = (i, run.rounds, run.calls, run.passes, run.edges, trials, accepted, float(z), time.time() - began)
                yield pa.RecordBatch.from_arrays([pa.array([v], pa.int32() if k == "case" else pa.float64() if k in ("z", "seconds") else pa.int64()) for k, v in zip(RESULT, row)], names=list(RESULT))

        schema = ", ".join(f"{k} {v}" for k, v in RESULT.items())
        return over_bit_lists(g, work, schema) if dense else over_lists(g, vertices, work, schema)

    tasks = max(1, min(len(cases), BITS_TOGETHER // max(1, g.bytes) if dense else TOGETHER // max(1, g.m), 16))
    return reduce(DataFrame.union, [share(list(range(t, len(cases), tasks))) for t in range(tasks)])


def exact_weight(g: Graph, k: int, edge_budget: int = MODEL_EDGES) -> int:
    """The sum of the buckets' weights under the exact order, from one task that holds the graph's lists; no table of arcs."""
    if g.m > edge_budget:
        raise TooLarge(f"{g.m} edges exceed the budget of {edge_budget}")

    def work(lists: Lists) -> Iterator[pa.RecordBatch]:
        d = weights_over(lists, local_peel.exact_places(lists)[0], k)[2]
        yield pa.RecordBatch.from_arrays([pa.array([str(sum(x ** (k - 1) for x in d.tolist()))])], names=["z"])

    return int(over_lists(g, g.with_degrees().vertices, work, "z string").first()["z"])


def batches(trials: int, words: int, k: int) -> int:
    """Batches of trials that a memory of so many words takes."""
    return math.ceil(trials / max(1, words // (k * k)))
