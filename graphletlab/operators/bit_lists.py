"""Dense graphs under the experiments' machine: lists of neighbours as rows of bits, an eighth of a byte a pair, so that a task holds graphs of more than a billion edges."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from graphletlab.operators.bit_graph import STEP, Bits, ones, word_ones
from graphletlab.operators.bit_orders import ORDER_VERTICES, over_bits
from graphletlab.operators.local_peel import CHUNK, Lists
from graphletlab.session import ship_package

#: Rows whose unpacked bits are added up in bytes.
ADDED = 255
#: Rows that are placed together.
PLACED = 256


class BitLists(Bits, Lists):
    """Bits by the methods of Lists."""

    shrinks = False  # a row is as long however few of its neighbours stay

    @property
    def arcs(self) -> int:
        return int(self.degrees().sum())

    def near(self, i: int) -> np.ndarray:
        return np.flatnonzero(self.bits(i))

    def rows_of(self, which: np.ndarray, most: int) -> Iterator[tuple[slice, np.ndarray]]:
        """Runs of `which`, and their bits in bytes."""
        for at in range(0, len(which), most):
            run = slice(at, min(at + most, len(which)))
            yield run, np.unpackbits(self.held[which[run]], axis=1, count=self.n)

    def rows(self, which: np.ndarray, most: int = CHUNK) -> Iterator[tuple[slice, np.ndarray, np.ndarray]]:
        for run, x in self.rows_of(which, max(1, most // max(1, self.n))):
            yield run, *np.nonzero(x)

    def packed(self, which: np.ndarray) -> np.ndarray:
        """A row of bits with those of `which` set."""
        x = np.zeros(self.width * 8, bool)
        x[which] = True
        return np.packbits(x)

    def pairs(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Whether each of a is tied to each of b, in bytes."""
        return self.held[a[:, None], b >> 3] >> (7 - (b & 7)).astype(np.uint8) & 1

    def less(self, degree: np.ndarray, gone: np.ndarray) -> None:
        for _, x in self.rows_of(gone, ADDED):
            degree -= x.sum(0, dtype=np.uint8)

    def closed(self, placed: np.ndarray) -> Iterator[tuple[slice, np.ndarray]]:
        before = np.zeros(self.width, np.uint8)
        for at in range(0, len(placed), PLACED):
            own = placed[at : at + PLACED]
            count = ones(self.held[own] & before) + np.tril(self.pairs(own, own), -1).sum(1, dtype=np.int64)
            yield slice(at, at + len(own)), count
            before |= self.packed(own)

    def alike(self, which: np.ndarray, group: np.ndarray) -> np.ndarray:
        out, step = np.zeros(len(which), np.int64), max(1, STEP // max(1, self.width))
        for b in np.unique(group).tolist():
            own = np.flatnonzero(group == b)
            mask = self.packed(which[own])
            for at in range(0, len(own), step):
                here = own[at : at + step]
                out[here] = ones(self.held[which[here]] & mask)
        return out

    def later_counts(self, rank: np.ndarray) -> np.ndarray:
        back, d = np.argsort(rank)[::-1], np.zeros(self.n, np.int64)
        for run, count in self.closed(back):
            d[back[run]] = count
        return d

    def by_rank(self, rank: np.ndarray, order: np.ndarray) -> "BitNear":
        return BitNear(self, order)

    def inside(self, which: np.ndarray) -> Lists:
        """As lists in numbers: what is loaded has the edges of a budget."""
        parts, count, step = [np.zeros(0, np.int32)], np.zeros(len(which), np.int64), max(1, CHUNK // max(1, len(which)))
        for at in range(0, len(which), step):
            own, to = np.nonzero(self.pairs(which[at : at + step], which))
            parts.append(to.astype(np.int32))
            count[at : at + step] = np.bincount(own, minlength=min(step, len(which) - at))
        out = Lists()
        out.ids, out.n, out.to, out.start = self.ids[which], len(which), np.concatenate(parts), np.concatenate([[0], np.cumsum(count)])
        return out

    def without_isolated(self) -> "BitLists":
        """A vertex with no edge is none of the graph's."""
        stay = np.flatnonzero(self.degrees())
        if len(stay) == self.n:
            return self
        out = BitLists(self.ids[stay], np.zeros(0))
        for run, x in self.rows_of(stay, max(1, STEP // self.n)):
            own = np.packbits(x[:, stay], axis=1)
            out.held[run, : own.shape[1]] = own
        return out


class BitNear:
    """As Near. A vertex's bits by rank, latest first, in words, and how many are set before each word."""

    def __init__(self, lists: BitLists, order: np.ndarray):
        self.lists, self.order, self.back = lists, order, np.ascontiguousarray(order[::-1])

    def of(self, v: int) -> tuple[np.ndarray, np.ndarray]:
        row = np.zeros(self.lists.width, np.uint8)
        own = np.packbits(self.lists.bits(self.order[v])[self.back])
        row[: len(own)] = own
        return row.view(">u8"), np.concatenate([[0], np.cumsum(word_ones(row))])

    def size(self, own: tuple[np.ndarray, np.ndarray]) -> int:
        return 4 * len(own[0])  # of 32 bits, as those of lists

    def later(self, own: tuple[np.ndarray, np.ndarray], v: int) -> int:
        word, bits = divmod(self.lists.n - v, 64)
        return int(own[1][word]) + ((int(own[0][word]) >> 64 - bits).bit_count() if bits else 0)

    def pick(self, own: tuple[np.ndarray, np.ndarray], x: int) -> int:
        word = int(np.searchsorted(own[1], x, "right")) - 1
        bits = int(own[0][word])
        for _ in range(x - int(own[1][word])):
            bits ^= 1 << bits.bit_length() - 1
        return self.lists.n - 1 - 64 * word - (64 - bits.bit_length())

    def has(self, own: tuple[np.ndarray, np.ndarray], v: int) -> bool:
        word, bit = divmod(self.lists.n - 1 - v, 64)
        return bool(int(own[0][word]) >> 63 - bit & 1)


@dataclass
class BitRows:
    """A graph in a table of rows of bits (`bit_orders.gnp_bits`), with ids that may have no edge; n: those that have one, m: edges."""

    bits: DataFrame
    ids: int
    n: int
    m: int

    @property
    def bytes(self) -> int:
        """What a task holds."""
        return self.ids * (-(-self.ids // 64) * 8)


def bit_rows(bits: DataFrame) -> BitRows:
    """The sizes of a table of rows of bits, from one scan in tasks."""
    ship_package(bits.sparkSession)
    ids = bits.count()
    width = -(-ids // 64) * 8

    def sizes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tied, m = np.zeros(width, np.uint8), 0
        for batch in batches:
            for i, own in zip(batch.column(0).to_pylist(), batch.column(1)):
                row, at = np.zeros(width, np.uint8), i >> 3
                later = np.frombuffer(own.as_buffer(), np.uint8)
                row[at : at + len(later)] = later
                if count := int(word_ones(row).sum()):
                    tied |= row
                    tied[at] |= 128 >> (i & 7)
                    m += count
        yield pa.RecordBatch.from_arrays([pa.array([tied.tobytes()], pa.binary()), pa.array([m], pa.int64())], names=["tied", "m"])

    parts = bits.select("at", "later").mapInArrow(sizes, "tied binary, m bigint").collect()  # a row a task
    tied = np.zeros(width, np.uint8)
    for r in parts:
        tied |= np.frombuffer(r["tied"], np.uint8)
    return BitRows(bits, ids, int(word_ones(tied).sum()), sum(r["m"] for r in parts))


def over_bit_lists(g: BitRows, work: Callable[[Lists], Iterator[pa.RecordBatch]], schema: str, most: int = ORDER_VERTICES) -> DataFrame:
    """Runs work over g's lists in one task, as over_lists()."""
    return over_bits(g.bits, None, lambda own, _: work(own.without_isolated()), schema, most, BitLists, g.ids)
