"""Byte-level BPE over merge ranks: encoding by a hierarchical-bitmap rank queue, and decoding.

A pre-token is a linked list of parts. Every adjacent pair whose joined bytes have a rank sits in the bucket of
that rank, as the position of its left part. A two-level bitmap over ranks finds the least non-empty bucket with
two find-first-set steps; an entry whose pair has changed since is stale and skipped. A pre-token of n bytes takes
O(n) queue operations, so that very long ones stay cheap.

Null texts count as empty and give no ids. Ids outside the vocabulary can't be decoded and raise ValueError; null
lists of ids decode to no bytes. Rows are independent: repeated ids or rows need no care, extra columns pass through.
"""

from __future__ import annotations

import base64
from functools import lru_cache

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from graphletlab.llm.batches import TwoAges, append_columns, as_text

#: Ranks of one bitmap word.
WORD_BITS = 8
LOW = (1 << WORD_BITS) - 1
_BITS = [1 << i for i in range(1 << WORD_BITS)]
#: Distinct pre-tokens that a worker keeps encoded, in each of two ages; longer pre-tokens aren't kept.
CACHE_ENTRIES, CACHE_LENGTH = 400_000, 48


class RankQueue:
    """A priority queue of (rank, position) with few ranks and many positions."""

    __slots__ = ("buckets", "top", "words")

    def __init__(self):
        self.top, self.words, self.buckets = 0, {}, {}

    def push(self, rank: int, position: int) -> None:
        bucket = self.buckets.get(rank)
        if bucket is not None:
            bucket.append(position)
            return
        self.buckets[rank] = [position]
        word, bit = rank >> WORD_BITS, _BITS[rank & LOW]
        bits = self.words.get(word)
        if bits is None:
            self.words[word] = bit
            self.top |= 1 << word
        else:
            self.words[word] = bits | bit

    def pop(self) -> tuple[int, list[int]]:
        """The least rank and its whole bucket, leftmost position first."""
        top, words = self.top, self.words
        word = (top & -top).bit_length() - 1
        bits = words[word]
        low = bits & -bits
        if bits == low:
            self.top = top & (top - 1)
            del words[word]
        else:
            words[word] = bits ^ low
        rank = (word << WORD_BITS) + low.bit_length() - 1
        bucket = self.buckets.pop(rank)
        if len(bucket) > 1:
            bucket.sort()
        return rank, bucket


class RankTable:
    """The merge ranks of a vocabulary file: lines of base64 bytes and rank."""

    def __init__(self, ranks: dict[bytes, int]):
        self.ranks, self.longest = ranks, max(map(len, ranks), default=1)
        by_id = [b""] * (max(ranks.values(), default=-1) + 1)
        for token, rank in ranks.items():
            by_id[rank] = token
        self.tokens = pa.array(by_id, pa.binary())

    def encode(self, piece: bytes) -> list[int]:
        """Ids of one pre-token."""
        ranks, longest = self.ranks, self.longest
        if (whole := ranks.get(piece)) is not None:
            return [whole]
        n, get = len(piece), ranks.get
        end = list(range(1, n + 1))  # of the part that starts here; also where the next part starts
        before = list(range(-1, n - 1))
        pair = [-1] * (n + 1)  # the rank of the part that starts here joined with the next one
        queue = RankQueue()
        push, pop = queue.push, queue.pop
        for i in range(n - 1):
            if (rank := get(piece[i : i + 2])) is not None:
                pair[i] = rank
                push(rank, i)
        while queue.top:
            rank, bucket = pop()
            for k, i in enumerate(bucket):
                if pair[i] != rank:
                    continue  # stale
                j = end[i]
                end[i] = stop = end[j]
                pair[j] = pair[i] = -1
                least = rank
                if stop < n:
                    before[stop] = i
                    after = end[stop]
                    if after - i <= longest and (new := get(piece[i:after])) is not None:
                        pair[i] = new
                        push(new, i)
                        least = new
                h = before[i]
                if h >= 0:
                    pair[h] = -1
                    if stop - h <= longest and (new := get(piece[h:stop])) is not None:
                        pair[h] = new
                        push(new, h)
                        if new < least:
                            least = new
                if least < rank:  # a better merge has come up: the rest of this bucket waits
                    for later in bucket[k + 1 :]:
                        if pair[later] == rank:
                            push(rank, later)
                    break
        ids, i = [], 0
        while i < n:
            ids.append(ranks[piece[i : end[i]]])
            i = end[i]
        return ids


@lru_cache(4)
def load_ranks(path: str) -> RankTable:
    with open(path, "rb") as f:
        return RankTable({base64.b64decode(token): int(rank) for token, rank in map(bytes.split, f)})


@lru_cache(4)
def encoder(path: str, pattern: str):
    """From a text to its ids as little-endian 32-bit bytes."""
    table, split = load_ranks(path), regex.compile(pattern).findall

    def packed(piece: str) -> bytes:
        return np.array(table.encode(piece.encode()), "<i4").tobytes()

    cache = TwoAges(packed, CACHE_ENTRIES)
    cached = cache.__getitem__

    def encode(text: str) -> bytes:
        pieces = split(text)
        if pieces and len(max(pieces, key=len)) > CACHE_LENGTH:
            return b"".join([cached(p) if len(p) <= CACHE_LENGTH else packed(p) for p in pieces])
        return b"".join(map(cached, pieces))

    return encode


def encode_documents(df: DataFrame, ranks_path: str, pattern: str, text: str = "text", ids: str = "ids", keep: list[str] | None = None) -> DataFrame:
    """Adds the column ids (array<int>): each match of pattern is encoded by itself, without special tokens."""

    def make():
        encode = encoder(ranks_path, pattern)

        def work(column: pa.Array) -> list[pa.Array]:
            parts = list(map(encode, as_text(column)))
            offsets = np.zeros(len(parts) + 1, np.int32)
            np.cumsum([len(p) // 4 for p in parts], out=offsets[1:])
            return [pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.frombuffer(b"".join(parts), "<i4")))]

        return work

    return append_columns(df, make, [text], {ids: "array<int>"}, keep)


def decode_documents(df: DataFrame, ranks_path: str, ids: str = "ids", decoded: str = "decoded", keep: list[str] | None = None) -> DataFrame:
    """Adds the column decoded (binary): the bytes that the ids stand for."""

    def make():
        tokens = load_ranks(ranks_path).tokens
        n = len(tokens)

        def work(column: pa.Array) -> list[pa.Array]:
            column = column.fill_null([]) if column.null_count else column
            flat = column.flatten()
            values = flat.to_numpy(zero_copy_only=False)
            if flat.null_count or len(values) and (values.min() < 0 or values.max() >= n):
                raise ValueError("ids outside the vocabulary")
            taken = tokens.take(flat)
            starts = np.frombuffer(taken.buffers()[1], np.int32)[taken.offset : taken.offset + len(taken) + 1] if len(taken) else np.zeros(1, np.int32)
            bounds = np.concatenate([[0], np.cumsum(column.value_lengths().to_numpy(zero_copy_only=False))]).astype(np.int64)
            return [pa.Array.from_buffers(pa.binary(), len(column), [None, pa.py_buffer(np.ascontiguousarray(starts[bounds], np.int32)), taken.buffers()[2] or pa.py_buffer(b"")])]

        return work

    return append_columns(df, make, [ids], {decoded: "binary"}, keep)
