"""Graphs in one task: lists of neighbours in 32-bit numbers, filled from a stream of edges, so that neither the stream nor a copy of it is held."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphletlab.operators.graph import Graph
from graphletlab.operators.local_peel import CHUNK, Lists
from graphletlab.session import ship_package


#: Numbers of a page, as a power of two.
PAGE = 12


class Places:
    """Where numbers stand in an ascending list that has them all: looked up in pages where the list is dense enough, else searched."""

    def __init__(self, ids: np.ndarray):
        self.ids, self.page = ids, None
        if not len(ids) or (int(ids[-1]) - int(ids[0])) >> PAGE > 4 * len(ids):
            return
        far = ids - ids[0]
        used = np.unique(far >> PAGE)
        if len(used) << PAGE > 4 * len(ids) + (1 << PAGE):
            return
        self.page = np.zeros(int(used[-1]) + 1, np.int32)
        self.page[used] = np.arange(len(used), dtype=np.int32)
        self.slot = np.zeros(len(used) << PAGE, np.int32)
        self.slot[self._slots(far)] = np.arange(len(ids), dtype=np.int32)

    def _slots(self, far: np.ndarray) -> np.ndarray:
        return (self.page[far >> PAGE].astype(np.int64) << PAGE) | (far & ((1 << PAGE) - 1))

    def of(self, x: np.ndarray) -> np.ndarray:
        return np.searchsorted(self.ids, x) if self.page is None else self.slot[self._slots(x - self.ids[0])]


class Compact(Lists):
    """ids (ascending), and each vertex's neighbours by their places in ids: to[start[i]:start[i + 1]], in any order."""

    def __init__(self, ids: np.ndarray, degrees: np.ndarray):
        if len(ids) >= 1 << 31:
            raise ValueError(f"{len(ids)} vertices don't fit 32-bit numbers")
        at = np.argsort(ids, kind="stable")
        self.ids, self.n = ids[at], len(ids)
        self.start = np.zeros(self.n + 1, np.int64)
        np.cumsum(degrees[at], out=self.start[1:])
        self.to = np.empty(self.start[-1], np.int32)
        self._free = self.start[:-1].copy()
        self._places = Places(self.ids)

    def add(self, src: np.ndarray, dst: np.ndarray) -> None:
        """Edges, once each."""
        a, b = (self._places.of(x).astype(np.int64) for x in (src, dst))
        both = np.concatenate([a << 32 | b, b << 32 | a])
        both.sort()
        a, b = both >> 32, both.astype(np.int32)  # the low half
        first = np.flatnonzero(np.concatenate([[True], a[1:] != a[:-1]])) if len(a) else np.zeros(0, np.int64)
        count = np.diff(np.append(first, len(a)))
        own = a[first]
        self.to[np.repeat(self._free[own] - first, count) + np.arange(len(a))] = b
        self._free[own] += count

    def filled(self) -> None:
        """No edge follows: what only add() needs goes."""
        del self._free, self._places


def lists_of(src: np.ndarray, dst: np.ndarray, ids: np.ndarray | None = None) -> Compact:
    """Of edges in arrays, and vertices that may have none."""
    own, degree = np.unique(np.concatenate([src, dst]), return_counts=True)
    if ids is not None:
        every = np.union1d(own, ids)
        full = np.zeros(len(every), np.int64)
        full[np.searchsorted(every, own)] = degree
        own, degree = every, full
    out = Compact(own.astype(np.int64), degree)
    for at in range(0, len(src), CHUNK):
        out.add(src[at : at + CHUNK], dst[at : at + CHUNK])
    out.filled()
    return out


def over_lists(g: Graph, vertices: DataFrame, work: Callable[[Lists], Iterator[pa.RecordBatch]], schema: str, make: type = Compact) -> DataFrame:
    """Runs work over g's lists in one task. vertices: v, deg, from a table. Rows of both tables stream into the task without a shuffle.
    make: what holds the graph, from ids and degrees, and add() for edges."""
    ship_package(g.edges.sparkSession)
    n = vertices.count()
    rows = vertices.select(F.col("v").alias("a"), F.col("deg").cast("bigint").alias("b"), F.lit(False).alias("edge")).unionByName(g.edges.select(F.col("src").alias("a"), F.col("dst").alias("b"), F.lit(True).alias("edge")))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known, early, got, lists = [], [], 0, None
        for batch in batches:
            a, b, edge = (batch.column(i).to_numpy(zero_copy_only=False) for i in range(3))
            if not edge.all():
                known.append((a[~edge], b[~edge]))
                got += len(known[-1][0])
            if edge.any():
                early.append((a[edge], b[edge]))
            if lists is None and got == n:
                lists = make(*(np.concatenate([k[i] for k in known] or [np.zeros(0, np.int64)]) for i in (0, 1)))
                known = []
            if lists is not None and sum(len(x) for x, _ in early) >= CHUNK // 4:
                lists.add(*(np.concatenate([e[i] for e in early]) for i in (0, 1)))
                early = []
        if lists is None:
            lists = make(np.zeros(0, np.int64), np.zeros(0, np.int64))
        if early:
            lists.add(*(np.concatenate([e[i] for e in early]) for i in (0, 1)))
        del early, known
        lists.filled()
        yield from work(lists)

    return rows.coalesce(1).mapInArrow(run, schema)
