"""Dense graphs in tasks, a bit a pair: what the closed forms need, without a table of triangles.

Of a graph with more than half of all pairs, sets of four that are all joined are counted by what they are among the pairs it hasn't: sets
without such a pair, by inclusion and exclusion over the graphs that one, two, ... six such pairs can make.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce
from math import comb

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from graphletlab.operators.compact import over_lists
from graphletlab.operators.graph import Graph

#: Vertices of a graph that a task holds as bits (128 MB), and the least share of pairs for which that pays.
BIT_VERTICES, BIT_SHARE = 32_768, 1 / 32
#: Bytes that a step looks at together.
STEP = 1 << 22
#: Tasks among which the vertices are dealt.
TASKS = 6
SUMS = ("common", "triangles", "diamonds", "paws", "paths", "un_common", "un_triangles", "un_diamonds", "un_paws", "un_paths", "cliques")
_ONES = np.array([bin(i).count("1") for i in range(256)], np.uint8)


def ones(rows: np.ndarray) -> np.ndarray:
    """Bits set in each row of bytes; as words of eight bytes where numpy counts them itself."""
    if hasattr(np, "bitwise_count"):
        return np.bitwise_count(rows.view(np.uint64)).sum(1, dtype=np.int64)
    return _ONES[rows].sum(1, dtype=np.int64)


def word_ones(row: np.ndarray) -> np.ndarray:
    """Bits set in each eight bytes of a row."""
    return ones(row.reshape(-1, 8))


class Bits:
    """Rows of bits, first bit highest, whole words of eight bytes. Filled as Compact is."""

    def __init__(self, ids: np.ndarray, degrees: np.ndarray):
        self.ids, self.n = np.sort(ids), len(ids)
        self.width = -(-self.n // 64) * 8
        self.held = np.zeros((self.n, self.width), np.uint8)

    def add(self, src: np.ndarray, dst: np.ndarray) -> None:
        """Edges, once each."""
        a, b = (np.searchsorted(self.ids, x) for x in (src, dst))
        flat = self.held.reshape(-1)
        for x, y in ((a, b), (b, a)):
            np.bitwise_or.at(flat, x * self.width + (y >> 3), (128 >> (y & 7)).astype(np.uint8))

    def filled(self) -> None:
        """Nothing is kept for add() alone."""

    def degrees(self) -> np.ndarray:
        step = max(1, STEP // max(1, self.width))
        return np.concatenate([np.zeros(0, np.int64), *(ones(self.held[i : i + step]) for i in range(0, self.n, step))])

    def bits(self, i: int) -> np.ndarray:
        return np.unpackbits(self.held[i], count=self.n).view(bool)


def inner_triangles(own: Bits, among: np.ndarray, flip: bool) -> int:
    """Triangles among the vertices `among` (ascending), of the graph or, flipped, of the pairs that it hasn't."""
    d = len(among)
    if d < 3:
        return 0
    width = -(-d // 64) * 8
    later, step, total = np.zeros((d, width), np.uint8), max(1, STEP // d), 0
    byte, shift = among >> 3, (7 - (among & 7)).astype(np.uint8)
    for at in range(0, d, step):
        x = (own.held[among[at : at + step, None], byte] >> shift & 1) ^ flip
        x &= np.arange(d) > np.arange(at, at + len(x))[:, None]
        later[at : at + step, : -(-d // 8)] = np.packbits(x, axis=1)
    most = max(1, STEP // width)
    for at in range(0, d, step):
        b, c = np.nonzero(np.unpackbits(later[at : at + step], axis=1, count=d))
        for i in range(0, len(b), most):
            total += int(ones(later[b[i : i + most] + at] & later[c[i : i + most]]).sum())
    return total


def sums_of(own: Bits, vertices: np.ndarray, flip: bool) -> list[int]:
    """SUMS over pairs and sets whose first vertex is among `vertices`; un_ for pairs that the graph hasn't. Triangles by their edges, so
    three times each; cliques of the graph, or, with flip, of those pairs."""
    n, deg = own.n, own.degrees()
    out, step = [0] * len(SUMS), max(1, STEP // max(1, own.width))
    un = n - 1 - deg
    for a in vertices.tolist():
        tied = own.bits(a)[a + 1 :]
        for at in range(a + 1, n, step):
            to = min(n, at + step)
            both, d, joined = ones(own.held[at:to] & own.held[a]), deg[at:to], tied[at - a - 1 : to - a - 1]
            neither = n - 2 - (deg[a] - joined) - (d - joined) + both
            for first, common, of, degree in ((0, both, joined, deg), (5, neither, ~joined, un)):
                t, ends = common[of], degree[at:to][of]
                mine = (common * (common - 1) // 2, t, t * (t - 1) // 2, t * (degree[a] - 2 + ends - 2), (degree[a] - 1) * (ends - 1))
                for i, x in enumerate(mine):
                    out[first + i] += int(x.sum())
        out[10] += inner_triangles(own, a + 1 + np.flatnonzero(tied != flip), flip)
    return out


def cliques_by_what_is_not(n: int, m: int, degrees_2: int, degrees_3: int, triangles: int, paths: int, cycles: int, paws: int, diamonds: int, cliques: int) -> int:
    """Sets of four without any of m pairs, from how often those pairs make each graph (not only induced ones); degrees_2, degrees_3: stars of two and three."""
    two = degrees_2 * (n - 3) + comb(m, 2) - degrees_2
    three = triangles * (n - 3) + degrees_3 + paths
    return comb(n, 4) - m * comb(n - 2, 2) + two - three + cycles + paws - diamonds + cliques


def fits(g: Graph) -> bool:
    return g.n <= BIT_VERTICES and 2 * g.m >= BIT_SHARE * g.n * max(g.n - 1, 1) and g.m > 0


def four_sums(g: Graph) -> dict[str, int]:
    """claws, paths, paws, cycles, diamonds, cliques (none of them only induced) and triangles of a graph that fits()."""
    vertices = g.with_degrees().vertices
    n, m = g.n, g.m
    flip = 4 * m > n * (n - 1)

    def share(t: int):
        def work(own: Bits) -> Iterator[pa.RecordBatch]:
            row = sums_of(own, np.arange(t, own.n, TASKS), flip)
            yield pa.RecordBatch.from_arrays([pa.array([x], pa.int64()) for x in row], names=list(SUMS))

        return over_lists(g, vertices, work, ", ".join(f"{x} bigint" for x in SUMS), Bits)

    rows = reduce(DataFrame.union, [share(t) for t in range(TASKS)]).collect()  # a row a task
    s = {x: sum(r[x] for r in rows) for x in SUMS}
    degrees = {r["deg"]: r["n"] for r in vertices.groupBy("deg").count().withColumnRenamed("count", "n").collect()}  # as many as the vertices at most

    def graph(un: str, degree) -> dict[str, int]:
        t = s[un + "triangles"] // 3
        stars = [sum(k * comb(degree(d), i) for d, k in degrees.items()) for i in (2, 3)]
        return {"degrees_2": stars[0], "degrees_3": stars[1], "triangles": t, "paths": s[un + "paths"] - 3 * t, "cycles": s[un + "common"] // 2, "paws": s[un + "paws"] // 2, "diamonds": s[un + "diamonds"]}

    own = graph("", lambda d: d)
    cliques = s["cliques"] if not flip else cliques_by_what_is_not(n, n * (n - 1) // 2 - m, **graph("un_", lambda d: n - 1 - d), cliques=s["cliques"])
    return {**own, "cliques": cliques}
