"""The exact order of a dense graph and its check, over rows of bits that are drawn in tasks: no table of edges, which would be some hundred times as large."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphletlab.functions.digests import first_48
from graphletlab.operators.bit_graph import Bits
from graphletlab.operators.orders import TooLarge
from graphletlab.session import ship_package, write_scratch

#: Vertices of a graph that one task holds as bits (800 MB).
ORDER_VERTICES = 80_000
#: Pairs that a task draws.
DRAWN = 20_000_000
#: Rows that are turned over together.
BLOCK = 512
#: Below every degree, however often it is lowered.
GONE = -(1 << 30)


def gnp_bits(ids: DataFrame, p: float, seed: str = "dense") -> DataFrame:
    """v, at, later: the draws of gnp_hash(), a row a vertex. at: its place among all ids in ascending order. later: the bits of v's row over all ids in ascending order, first bit highest, from the
    byte that holds v's own place on; only those after v are set. In a table."""
    spark = ids.sparkSession
    ship_package(spark)
    ids = write_scratch(ids.where("v is not null").distinct(), "ids")
    n, limit = ids.count(), int(p * (1 << 48))
    tasks = max(1, n * n // 2 // DRAWN)

    def draw(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        got = [(b.column(0).to_numpy(), b.column(1).to_numpy()) for b in batches]
        if not got:
            return
        own, at = np.sort(np.concatenate([v for _, v in got])), int(got[0][0][0])
        for i in range(at, len(own), tasks):
            row = np.zeros(len(own) - 8 * (i >> 3), bool)
            row[i % 8 + 1 :] = first_48(f"{seed}:{own[i]}:", own[i + 1 :]) < limit if p < 1 else True
            yield pa.RecordBatch.from_arrays([pa.array([own[i]], pa.int64()), pa.array([i], pa.int64()), pa.array([np.packbits(row).tobytes()], pa.binary())], names=["v", "at", "later"])

    every = spark.range(0, tasks, 1, tasks).withColumnRenamed("id", "task").crossJoin(F.broadcast(ids))  # each task sees all ids
    return write_scratch(every.mapInArrow(draw, "v bigint, at bigint, later binary"), "bits")


def _turned(own: Bits) -> None:
    """Each bit on the other side too, from rows that have only later ones."""
    for at in range(0, own.n, BLOCK):
        rows = np.unpackbits(own.held[at : at + BLOCK, at >> 3 :], axis=1)
        turned = np.packbits(np.ascontiguousarray(rows.T), axis=1)[: own.n - at]
        own.held[at:, at >> 3 : (at >> 3) + turned.shape[1]] |= turned


def over_bits(bits: DataFrame, order: DataFrame | None, work: Callable[[Bits, np.ndarray], Iterator[pa.RecordBatch]], schema: str, most: int, make: type = Bits, n: int | None = None) -> DataFrame:
    """Runs work over the graph's bits, and the vertices' ranks (-1 for those without one), in one task. Rows go to their places as they come. n: the rows, if known."""
    n = bits.count() if n is None else n
    if n > most:
        raise TooLarge(f"{n} vertices exceed {most}")
    ship_package(bits.sparkSession)
    rows = bits.select("v", "later", F.col("at").alias("x"))
    if order is not None:
        rows = rows.unionByName(order.select("v", F.lit(None).cast("binary").alias("later"), F.col("rank").cast("bigint").alias("x")))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own, place = make(np.zeros(n, np.int64), np.zeros(0)), {}
        for batch in batches:
            for v, row, x in zip(batch.column(0).to_pylist(), batch.column(1), batch.column(2).to_pylist()):
                if not row.is_valid:
                    place[v] = x
                else:
                    own.ids[x] = v
                    later = np.frombuffer(row.as_buffer(), np.uint8)
                    own.held[x, x >> 3 : (x >> 3) + len(later)] = later
        _turned(own)
        yield from work(own, np.array([place.get(v, -1) for v in own.ids.tolist()], np.int64))

    return rows.coalesce(1).mapInArrow(run, schema)


def _batch(**columns) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in columns.values()], names=list(columns))


def exact_order_bits(bits: DataFrame, most: int = ORDER_VERTICES) -> DataFrame:
    """v, rank, d, as exact_order() of the same edges: a vertex of largest current degree, ties to the smaller id; vertices with no edge are none of the graph's."""

    def work(own: Bits, _) -> Iterator[pa.RecordBatch]:
        deg = own.degrees().astype(np.int32)
        deg[deg == 0] = GONE
        places, degrees = [], []
        while own.n and (top := int(deg[i := int(deg.argmax())])) >= 0:  # the first of the largest, so the smallest id
            places.append(i)
            degrees.append(top)
            np.subtract(deg, own.bits(i), out=deg, casting="unsafe", dtype=np.int32)
            deg[i] = GONE
        yield _batch(v=own.ids[places] if places else [], rank=np.arange(len(places)), d=degrees)

    return over_bits(bits, None, work, "v bigint, rank bigint, d bigint", most)


def dominance_bits(bits: DataFrame, order: DataFrame, most: int = ORDER_VERTICES) -> DataFrame:
    """v, rank, d, later_max, as dominance(): from the last vertex back, each one joins those after it, whose degrees it raises."""

    def work(own: Bits, rank: np.ndarray) -> Iterator[pa.RecordBatch]:
        here = np.flatnonzero(rank >= 0)
        back = here[np.argsort(rank[here])][::-1]
        deg, behind = np.zeros(own.n, np.int32), np.zeros(own.n, bool)
        d, top = np.zeros(len(back), np.int64), np.zeros(len(back), np.int64)
        for k, i in enumerate(back.tolist()):
            tied = own.bits(i) & behind
            np.add(deg, tied, out=deg, casting="unsafe", dtype=np.int32)
            deg[i] = d[k] = np.count_nonzero(tied)
            behind[i] = True
            top[k] = deg.max()
        yield _batch(v=own.ids[back], rank=rank[back], d=d, later_max=top)

    return over_bits(bits, order, work, "v bigint, rank bigint, d bigint, later_max bigint", most)
