"""Best-fit packing of token sequences by bin completion with branch and bound.

Lengths are whole numbers up to the capacity, so the lengths of any number of documents are a histogram with one
row a length: that, not the documents, goes to the driver (at most `capacity` rows). There a plan is searched: the
largest length left is completed by undominated fillings of the room beside it, fullest first; one filling is used
for as many sequences as the histogram allows. Best-fit decreasing is the first incumbent; a branch is cut when
its waste so far admits no better plan; the search ends at the lower bound or after NODES nodes. The plan is a list of
runs (length, first index, per sequence, first sequence, offset); each piece finds its run by its number among the
pieces of its length, which is counted shard by shard, so that a length that a third of all pieces have is no hot group.

Null texts count as empty: they have the end id alone. A document longer than the capacity is cut into
full pieces behind a first one that takes the rest. Pieces with equal lengths are told apart by shard, document and
number. An empty table gives no rows.
"""

from __future__ import annotations

import zlib
from bisect import bisect_right
from collections import Counter
from collections.abc import Iterator
from itertools import accumulate

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from graphletlab.llm import library_tokens
from graphletlab.llm.batches import append_columns, release_memory, slices, struct_of
from graphletlab.session import ship_package

#: Nodes that the search opens at most, and fillings that it tries at each.
NODES, COMPLETIONS = 4_000, 64
#: Lengths up to which a node's lower bound is worked out in full; beyond, its volume has to do. This changes time, not plans.
FEW_LENGTHS = 64
PIECES = {"doc_id": "bigint", "piece": "int", "start": "bigint", "length": "bigint", "ids_crc32": "bigint", "shard": "int"}


def cut(n: int, capacity: int) -> list[tuple[int, int]]:
    """(start, length) of the pieces of a document with n ids."""
    if n <= capacity:
        return [(0, n)]
    first = n % capacity or capacity
    return [(0, first), *((at, capacity) for at in range(first, n, capacity))]


def tokenize_pieces(df: DataFrame, tokenizer_path: str, end_id: int, capacity: int, doc_id: str = "doc_id", text: str = "text", with_ids: bool = False, slice_bytes: int = library_tokens.SLICE_BYTES) -> DataFrame:
    """A row a piece: doc_id, piece, start, length, ids_crc32, shard, and ids if asked for. slice_bytes: of text that a call encodes, which changes time and memory only."""
    ship_package(df.sparkSession)
    fields = PIECES | ({"ids": "array<bigint>"} if with_ids else {})

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode, shard, end = library_tokens.encoder(tokenizer_path), TaskContext.get().partitionId(), end_id.to_bytes(4, "little")
        for batch in batches:
            for part in slices(batch, library_tokens.SLICE_ROWS, slice_bytes):
                rows, ids = [], []
                flat, at = encode(part.column(1))
                raw, ends = flat.tobytes(), at.tolist()
                for i, a, b in zip(part.column(0).to_pylist(), ends, ends[1:]):
                    data = raw[4 * a : 4 * b] + end
                    for k, (start, length) in enumerate(cut(len(data) // 4, capacity)):
                        own = data[4 * start : 4 * (start + length)]
                        rows.append((i, k, start, length, zlib.crc32(own), shard))
                        if with_ids:
                            ids.append(np.frombuffer(own, "<u4").astype(np.int64))
                kinds = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int32())
                arrays = [pa.array(c, k) for c, k in zip(zip(*rows), kinds)]
                if with_ids:
                    offsets = np.concatenate([[0], np.cumsum([len(x) for x in ids])]).astype(np.int32)
                    arrays.append(pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.concatenate(ids))))
                yield pa.RecordBatch.from_arrays(arrays, names=list(fields))
                del flat, raw, rows, ids, arrays
                release_memory()

    return df.select(F.col(doc_id).cast("bigint").alias("doc_id"), F.col(text).alias("text")).mapInArrow(run, struct_of(fields))


def lower_bound(counts: dict[int, int], capacity: int) -> int:
    """Sequences that any plan needs: by volume, and by the lengths over half of the capacity with what can't join them."""
    best = -(-sum(s * n for s, n in counts.items()) // capacity)
    sizes = sorted(counts)
    for small in [1, *(s for s in sizes if 2 * s <= capacity)]:
        alone = sum(n for s, n in counts.items() if s > capacity - small)
        half = [(s, n) for s, n in counts.items() if capacity - small >= s and 2 * s > capacity]
        rest = sum(s * n for s, n in counts.items() if small <= s and 2 * s <= capacity)
        room = sum((capacity - s) * n for s, n in half)
        best = max(best, alone + sum(n for _, n in half) + max(0, -(-(rest - room) // capacity)))
    return best


def best_fit(counts: dict[int, int], capacity: int) -> list[tuple[tuple[int, ...], int]]:
    """Best-fit decreasing over a histogram: (filling, sequences) of each kind."""
    kinds: dict[int, Counter] = {}  # room left -> filling -> sequences
    rooms: list[int] = []
    for s in sorted(counts, reverse=True):
        left = counts[s]
        while left:
            rooms = sorted(r for r, c in kinds.items() if c)
            at = bisect_right(rooms, s - 1)
            if at == len(rooms):
                per = min(capacity // s, left)
                new = left // per
                kinds.setdefault(capacity - s * per, Counter())[(s,) * per] += new
                left -= new * per
                continue
            room = rooms[at]
            filling, n = next(iter(kinds[room].items()))
            per = min(room // s, left)
            used = min(n, left // per)
            kinds[room][filling] -= used
            if not kinds[room][filling]:
                del kinds[room][filling]
            kinds.setdefault(room - s * per, Counter())[filling + (s,) * per] += used
            left -= used * per
    return [(f, n) for c in kinds.values() for f, n in c.items() if n]


def fillings(room: int, counts: np.ndarray, sizes: list[int], most: int = COMPLETIONS) -> tuple[list[tuple[int, ...]], bool]:
    """Undominated fillings of a room from the lengths left (sizes: ascending; counts by length), fullest first, then with the largest
    length first; and whether these are all. At most `most` of those that nothing more fits into are looked at.

    A filling is dominated if a length in it could be swapped for a larger one that also fits.
    """
    fitting = sizes[: bisect_right(sizes, room)]
    if fitting and fitting[-1] == room:
        return [(room,)], True  # it could take the place of any other filling
    found: list[tuple[int, tuple[int, ...]]] = []

    # depth first over numbers of each length, largest length first; each step: next length's place, room left, what is taken, and what must
    # end up as more than the room: the smallest length of which one more could have been taken
    smaller = [0, *accumulate(s * int(counts[s]) for s in fitting)]  # what all lengths before a place add up to
    stack: list[tuple[int, int, tuple[int, ...], int]] = [(len(fitting) - 1, room, (), room + 1)]
    while stack and len(found) < most:
        at, left, taken, more = stack.pop()
        at = min(at, bisect_right(fitting, left) - 1)
        if left - smaller[at + 1] >= more:
            continue
        if at < 0:
            found.append((left, taken))
            continue
        s = fitting[at]
        top = min(left // s, int(counts[s]))
        for n in range(top + 1):  # the largest number is tried first
            stack.append((at - 1, left - n * s, taken + (s,) * n, more if n == counts[s] else min(more, s)))

    def dominated(filling: tuple[int, ...], waste: int) -> bool:
        used = Counter(filling)
        return any(counts[y] > used[y] for x in used for y in fitting[bisect_right(fitting, x) : bisect_right(fitting, x + waste)])

    return [f for waste, f in sorted(found, key=lambda f: (f[0], tuple(-x for x in f[1]))) if not dominated(f, waste)], not stack


def plan(counts: dict[int, int], capacity: int, nodes: int = NODES, completions: int = COMPLETIONS) -> list[tuple[tuple[int, ...], int]]:
    """(filling, sequences) of each kind, in as few sequences as the search finds."""
    counts = {s: n for s, n in counts.items() if n}
    full, rest = counts.pop(capacity, 0), counts
    done = [((capacity,), full)] if full else []
    if not rest:
        return done
    incumbent, bound = best_fit(rest, capacity), lower_bound(rest, capacity)
    volume = sum(s * n for s, n in rest.items())
    most = sum(n for _, n in incumbent)
    start = np.zeros(capacity + 1, np.int64)
    for s, n in rest.items():
        start[s] = n

    def choices(left: np.ndarray, used: int, waste: int, tried: frozenset):
        """Children of a node, best first: (discrepancies, lengths left, (filling, times), sequences used, waste, fillings of the same largest length that are no choice below)."""
        sizes = np.flatnonzero(left).tolist()
        largest = sizes[-1]
        after = left.copy()
        after[largest] -= 1
        some, _ = fillings(capacity - largest, after, [s for s in sizes if after[s]], completions)
        some = [f for f in some if f not in tried]
        for rank, f in enumerate(some):
            filling = (largest, *f)
            need = Counter(filling)
            top = min(int(left[s]) // n for s, n in need.items())
            for times in range(top, 0, -1):
                child = left.copy()
                for s, n in need.items():
                    child[s] -= n * times
                below = tried | frozenset(some[: rank + 1]) if child[largest] else frozenset()
                yield int(rank > 0) + int(times < top), child, (filling, times), used + times, waste + times * (capacity - sum(filling)), below

    allowed = 0
    while nodes > 0 and most > bound:
        stack, skipped = [(choices(start, 0, 0, frozenset()), None, allowed)], False
        while stack and nodes > 0 and most > bound:
            children, path, discrepancies = stack[-1]
            step = next(children, None)
            if step is None:
                stack.pop()
                continue
            cost, left, kind, used, waste, tried = step
            if cost > discrepancies:
                skipped = True
                continue
            nodes -= 1
            if waste > (most - 1) * capacity - volume:
                continue  # even with no more waste it won't beat the incumbent
            here = (kind, path)
            sizes = np.flatnonzero(left)
            if not len(sizes):
                most, incumbent = used, []
                while here:
                    incumbent.append(here[0])
                    here = here[1]
            elif len(sizes) > FEW_LENGTHS or used + lower_bound({int(s): int(left[s]) for s in sizes}, capacity) < most:
                stack.append((choices(left, used, waste, tried), here, discrepancies - cost))
        if not skipped:
            break  # all plans are seen or excluded
        allowed += 1
    return done + incumbent


def runs_of(kinds: list[tuple[tuple[int, ...], int]]) -> np.ndarray:
    """Rows (length, first index, per sequence, first sequence, offset), ascending: which pieces of a length go where."""
    taken, rows, base = Counter(), [], 0
    for filling, times in kinds:
        offset = 0
        for s, per in sorted(Counter(filling).items(), reverse=True):
            rows.append((s, taken[s], per, base, offset))
            taken[s] += per * times
            offset += s * per
        base += times
    return np.array(sorted(rows), np.int64).reshape(-1, 5)


def pack_pieces(pieces: DataFrame, capacity: int, nodes: int = NODES, completions: int = COMPLETIONS) -> DataFrame:
    """Adds sequence_id and offset to pieces (with doc_id, piece, length, shard). pieces is read twice: give it from a table."""
    per_shard = pieces.groupBy("shard", "length").agg(F.count("*").alias("n_here"))
    histogram = {r["length"]: r["n"] for r in per_shard.groupBy("length").agg(F.sum("n_here").alias("n")).collect()}  # at most capacity rows
    runs = runs_of(plan(histogram, capacity, nodes, completions))
    before = Window.partitionBy("length").orderBy("shard").rowsBetween(Window.unboundedPreceding, -1)  # a row a shard
    offsets = per_shard.select("shard", "length", F.coalesce(F.sum("n_here").over(before), F.lit(0)).alias("n_before"))
    here = Window.partitionBy("shard", "length").orderBy("doc_id", "piece", *(["start"] if "start" in pieces.columns else []))
    numbered = pieces.withColumn("n_own", F.row_number().over(here)).join(offsets, ["shard", "length"]).withColumn("index_of_length", F.col("n_before") + F.col("n_own") - 1)

    def make():
        keys = runs[:, 0] << 40 | runs[:, 1]

        def work(length: pa.Array, index: pa.Array) -> list[pa.Array]:
            s, i = (x.to_numpy(zero_copy_only=False).astype(np.int64) for x in (length, index))
            row = runs[np.searchsorted(keys, s << 40 | i, side="right") - 1]
            j = i - row[:, 1]
            return [pa.array(row[:, 3] + j // row[:, 2]), pa.array(row[:, 4] + j % row[:, 2] * s)]

        return work

    keep = [c for c in pieces.columns if c not in ("shard",)]
    return append_columns(numbered, make, ["length", "index_of_length"], {"sequence_id": "bigint", "offset": "bigint"}, keep)
