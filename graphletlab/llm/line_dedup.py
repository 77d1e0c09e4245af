"""Line dedup: lines that several documents hold stay only in the document with the smallest id.

Hashes of line keys are range-partitioned with document and position as the secondary sort, so that a line that a
third of all documents hold is spread over partitions too. Each task streams its sorted rows and knows the
first document of every hash but the one it starts with, whose first rows may lie in tasks before; those rows wait
for a table of each task's first and last hash. What leaves is one compressed bitmap of kept lines for each
document that loses any, not text.

A key: the line, stripped of ASCII white space at both ends, A-Z lower-cased. Null or empty text: one empty line.
Rows with the same id are one document; rows with null ids neither lose lines nor count as holders. A bitmap belongs
to (document, hash of text), so that rows which repeat an id with other text keep apart. Extra columns pass through.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphletlab.llm.batches import append_columns, as_bytes, as_text, emit_rows, struct_of
from graphletlab.session import ship_package, shuffle_partitions, write_scratch

#: Code points that a key must have to count.
LEAST_LENGTH = 10
ASCII_SPACE = b" \t\n\x0b\x0c\r"


def line_key(line: bytes) -> bytes:
    return line.strip(ASCII_SPACE).lower()


def _long_enough(key: bytes, least: int) -> bool:
    return len(key) >= least and (len(key) >= 4 * least or len(key.decode("utf-8", "replace")) >= least)


def line_hashes(df: DataFrame, doc_id: str = "doc_id", text: str = "text", least_length: int = LEAST_LENGTH) -> DataFrame:
    """A row for each line whose key counts: its 128-bit hash, document, text hash, position and the document's number of lines."""

    def make():
        def work(ids: pa.Array, hashes: pa.Array, column: pa.Array) -> list[pa.Array]:
            rows = []
            for i, h, data in zip(ids.to_pylist(), hashes.to_pylist(), as_bytes(column)):
                lines = data.split(b"\n")
                for at, line in enumerate(lines):
                    key = line_key(line)
                    if _long_enough(key, least_length):
                        digest = xxhash.xxh3_128_intdigest(key)
                        rows.append(((digest >> 64) - (1 << 63), (digest & (1 << 64) - 1) - (1 << 63), i, h, at, len(lines)))
            columns = zip(*rows) if rows else [[]] * 6
            return [pa.array(c, k) for c, k in zip(columns, (*[pa.int64()] * 4, pa.int32(), pa.int32()))]

        return work

    src = df.where(F.col(doc_id).isNotNull()).select(F.col(doc_id).cast("bigint").alias("doc_id"), F.xxhash64(F.coalesce(F.col(text), F.lit(""))).alias("text_hash"), F.col(text).alias("text"))
    return emit_rows(src, make, ["doc_id", "text_hash", "text"], {"h1": "bigint", "h2": "bigint", "doc_id": "bigint", "text_hash": "bigint", "at": "int", "n_lines": "int"})


#: Rows of the streamed pass: a dropped line, a line that waits for its hash's first document, or a task's first or last hash with its first document there.
DROPPED, WAITING, EDGE = 0, 1, 2
STREAMED = {"kind": "int", "h1": "bigint", "h2": "bigint", "doc_id": "bigint", "text_hash": "bigint", "at": "int", "n_lines": "int"}


def stream_first_occurrences(sorted_lines: DataFrame) -> DataFrame:
    """Over rows range-partitioned and sorted by hash, document and position."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hash_now, first_doc, leading = None, None, True
        for batch in batches:
            if not batch.num_rows:
                continue
            h1, h2, doc = (batch.column(i).to_numpy() for i in range(3))
            new = np.empty(len(h1), bool)
            new[1:] = (h1[1:] != h1[:-1]) | (h2[1:] != h2[:-1])
            new[0] = (h1[0], h2[0]) != hash_now
            run_no = np.cumsum(new)  # 0: goes on with the run of the batch before
            firsts = np.concatenate([[doc[0] if first_doc is None else first_doc], doc[new]])
            first = firsts[run_no]
            if hash_now is None:
                edges = [(int(h1[0]), int(h2[0]), int(doc[0]))]
                waits = run_no == 1
            else:
                edges, waits = [], (run_no == 0) if leading else np.zeros(len(h1), bool)
            leading = leading and bool(waits[-1])
            rows = np.flatnonzero(waits | (doc != first))
            kind = np.where(waits[rows], WAITING, DROPPED).astype(np.int32)
            out = [pa.array(kind), *(batch.column(i).take(pa.array(rows)) for i in range(6))]
            yield pa.RecordBatch.from_arrays(out, names=list(STREAMED))
            if edges:
                yield _edges(edges)
            hash_now, first_doc = (h1[-1], h2[-1]), first[-1]
        if hash_now is not None:
            yield _edges([(int(hash_now[0]), int(hash_now[1]), int(first_doc))])

    def _edges(rows):
        a, b, d = zip(*rows)
        n = len(rows)
        return pa.RecordBatch.from_arrays([pa.array([EDGE] * n, pa.int32()), pa.array(a, pa.int64()), pa.array(b, pa.int64()), pa.array(d, pa.int64()), pa.array([0] * n, pa.int64()), pa.array([0] * n, pa.int32()), pa.array([0] * n, pa.int32())], names=list(STREAMED))

    ship_package(sorted_lines.sparkSession)
    return sorted_lines.select("h1", "h2", "doc_id", "text_hash", "at", "n_lines").mapInArrow(run, struct_of(STREAMED))


def pack_bitmap(n_lines: int, dropped) -> bytes:
    """Kept lines as one bit each, most significant first, compressed."""
    keep = np.ones(n_lines, bool)
    keep[np.asarray(dropped, np.int64)] = False
    return zlib.compress(np.packbits(keep).tobytes(), 6)


def unpack_bitmap(data: bytes, n_lines: int) -> np.ndarray:
    return np.unpackbits(np.frombuffer(zlib.decompress(data), np.uint8), count=n_lines).astype(bool)


def keep_bitmaps(df: DataFrame, doc_id: str = "doc_id", text: str = "text", least_length: int = LEAST_LENGTH, partitions: int | None = None) -> DataFrame:
    """A row for each document that loses lines: doc_id, text_hash, n_lines, n_dropped, keep_bitmap."""
    n = partitions or shuffle_partitions(df.sparkSession)
    lines = line_hashes(df, doc_id, text, least_length)
    order = ["h1", "h2", "doc_id", "text_hash", "at"]
    streamed = write_scratch(stream_first_occurrences(lines.repartitionByRange(n, *order).sortWithinPartitions(*order)), "line-dedup")
    edges = streamed.where(F.col("kind") == EDGE).groupBy("h1", "h2").agg(F.min("doc_id").alias("first_doc"))  # at most two rows a task
    waiting = streamed.where(F.col("kind") == WAITING).join(F.broadcast(edges), ["h1", "h2"]).where(F.col("doc_id") != F.col("first_doc"))
    columns = ["doc_id", "text_hash", "at", "n_lines"]
    dropped = streamed.where(F.col("kind") == DROPPED).select(*columns).unionByName(waiting.select(*columns)).groupBy("doc_id", "text_hash").agg(F.max("n_lines").alias("n_lines"), F.collect_set("at").alias("dropped"))  # no more than a document's lines

    def make():
        def work(n_lines: pa.Array, positions: pa.Array) -> list[pa.Array]:
            lists = positions.to_pylist()
            return [pa.array([len(x) for x in lists], pa.int32()), pa.array([pack_bitmap(n, x) for n, x in zip(n_lines.to_pylist(), lists)], pa.binary())]

        return work

    return append_columns(dropped, make, ["n_lines", "dropped"], {"n_dropped": "int", "keep_bitmap": "binary"}, ["doc_id", "text_hash", "n_lines"])


def apply_bitmaps(df: DataFrame, bitmaps: DataFrame, doc_id: str = "doc_id", text: str = "text", kept: str = "kept_text", keep: list[str] | None = None) -> DataFrame:
    """df with n_lines, n_dropped and the text that stays. Texts that lose nothing pass as they are (null as empty)."""
    columns = [c for c in (df.columns if keep is None else keep) if c.lower() not in (kept.lower(), "n_lines", "n_dropped")]
    right = bitmaps.select(F.col("doc_id").alias("__id"), F.col("text_hash").alias("__hash"), F.col("n_lines").alias("__n"), F.col("n_dropped").alias("__d"), F.col("keep_bitmap").alias("__map"))
    left = df.select(*columns, F.col(doc_id).cast("bigint").alias("__doc"), F.coalesce(F.col(text), F.lit("")).alias("__text"))
    joined = left.join(right, (F.col("__doc") == F.col("__id")) & (F.xxhash64("__text") == F.col("__hash")), "left")

    def make():
        def work(column: pa.Array, maps: pa.Array) -> list[pa.Array]:
            out, totals, drops = [], [], []
            for x, m in zip(as_text(column), maps.to_pylist()):
                n = x.count("\n") + 1
                totals.append(n)
                if m is None:
                    out.append(x)
                    drops.append(0)
                    continue
                flags = unpack_bitmap(m, n)
                out.append("\n".join([line for line, stays in zip(x.split("\n"), flags) if stays]))
                drops.append(n - int(flags.sum()))
            return [pa.array(out, pa.string()), pa.array(totals, pa.int64()), pa.array(drops, pa.int64())]

        return work

    return append_columns(joined, make, ["__text", "__map"], {kept: "string", "n_lines": "bigint", "n_dropped": "bigint"}, columns)
