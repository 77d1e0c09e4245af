"""Token ids as length-delimited binary records with masked checksums, and a separate offset index.

A record: payload length (unsigned 64-bit, little-endian), masked checksum of these eight bytes (unsigned 32-bit),
payload, masked checksum of the payload. A payload: one byte with the width of an id in bytes (2 where the
vocabulary allows, else 4), then the ids, little-endian. The checksum is CRC-32, rotated and shifted as below so
that checksums of bytes that hold checksums stay sound.

write_records() deals documents out in ascending id order (null ids first, equal ids by the hash of their text), one shard
a task; a shard is written under the attempt's own name and renamed when whole, so a task that runs again replaces
it. The index (Parquet; one row a record) has what a shuffled read needs. Null and empty texts give records
that hold the end id alone; an empty table gives an empty index and no shards; extra columns aren't written.
"""

from __future__ import annotations

import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from graphletlab.llm import library_tokens
from graphletlab.llm.batches import append_columns, release_memory, slices, struct_of
from graphletlab.session import ship_package, shuffle_partitions

#: Fixed values of the format.
MASK_DELTA, MASK_ROTATE = 0xA282EAD8, 15
HEAD, TAIL = struct.Struct("<QI"), struct.Struct("<I")
#: Bytes that a read fetches at once.
FETCH_BYTES = 8 << 20
INDEX = {"shard": "int", "record": "bigint", "doc_id": "bigint", "offset": "bigint", "size": "int", "start_in_shard": "bigint", "n_tokens": "bigint"}


def masked(data: bytes) -> int:
    c = zlib.crc32(data)
    return ((c >> MASK_ROTATE | c << 32 - MASK_ROTATE) + MASK_DELTA) & 0xFFFFFFFF


def frame(payload: bytes) -> bytes:
    length = struct.pack("<Q", len(payload))
    return b"".join((length, TAIL.pack(masked(length)), payload, TAIL.pack(masked(payload))))


def unframe(data: memoryview, at: int = 0) -> tuple[memoryview, int]:
    """The payload of the record at a place, and where the next one starts. A wrong checksum raises ValueError."""
    length, check = HEAD.unpack_from(data, at)
    if masked(data[at : at + 8]) != check:
        raise ValueError(f"record length damaged at byte {at}")
    end = at + HEAD.size + length
    payload = data[at + HEAD.size : end]
    if masked(payload) != TAIL.unpack_from(data, end)[0]:
        raise ValueError(f"record damaged at byte {at}")
    return payload, end + TAIL.size


def pack_ids(ids: np.ndarray, width: int) -> bytes:
    return bytes((width,)) + ids.astype(f"<u{width}").tobytes()


def unpack_ids(payload: memoryview) -> np.ndarray:
    return np.frombuffer(payload, f"<u{payload[0]}", offset=1).astype("<u4")


def _open(folder: str):
    from pyarrow import fs

    return fs.FileSystem.from_uri(folder)


def write_records(df: DataFrame, folder: str, tokenizer_path: str, end_id: int, doc_id: str = "doc_id", text: str = "text", partitions: int | None = None) -> None:
    """Writes shards and index of df's documents under folder (a URI that every executor can write)."""
    spark = df.sparkSession
    ship_package(spark)
    n = partitions or shuffle_partitions(spark)
    ordered = df.select(F.col(doc_id).cast("bigint").alias("doc_id"), F.col(text).alias("text")).repartitionByRange(n, F.col("doc_id"), F.xxhash64("text")).sortWithinPartitions("doc_id", F.xxhash64("text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode, width = library_tokens.encoder(tokenizer_path), 2 if max(library_tokens.vocabulary_size(tokenizer_path), end_id + 1) <= 1 << 16 else 4
        context = TaskContext.get()
        shard, end = context.partitionId(), end_id.to_bytes(width, "little")
        store, top = _open(folder)
        place, temporary = f"{top}/shard-{shard:06d}.rec", f"{top}/_attempt-{shard:06d}-{context.taskAttemptId()}"
        out, at, record, start = None, 0, 0, 0
        try:
            for batch in batches:
                for part in slices(batch, library_tokens.SLICE_ROWS, library_tokens.SLICE_BYTES):
                    if out is None:
                        store.create_dir(top, recursive=True)
                        out = store.open_output_stream(temporary)
                    rows, framed = [], []
                    flat, ends = encode(part.column(1))
                    raw, ends = flat.astype(f"<u{width}").tobytes(), (width * ends).tolist()
                    for i, a, b in zip(part.column(0).to_pylist(), ends, ends[1:]):
                        record_bytes = frame(bytes((width,)) + raw[a:b] + end)
                        n = (b - a) // width + 1
                        framed.append(record_bytes)
                        rows.append((shard, record, i, at, len(record_bytes), start, n))
                        at, record, start = at + len(record_bytes), record + 1, start + n
                    for at_once in range(0, len(framed), 256):
                        out.write(b"".join(framed[at_once : at_once + 256]))
                    del flat, raw, framed
                    release_memory()
                    kinds = (pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.int64())
                    yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), kinds)], names=list(INDEX))
        except BaseException:
            if out is not None:  # an attempt that fails or is stopped leaves nothing
                out.close()
                store.delete_file(temporary)
            raise
        if out is not None:
            out.close()
            store.move(temporary, place)

    ordered.mapInArrow(run, struct_of(INDEX)).write.mode("overwrite").parquet(f"{folder}/index")


def read_index(spark: SparkSession, folder: str) -> DataFrame:
    """The index with start: the ids of all records before each one, by sums over shards and then inside them."""
    index = spark.read.schema(struct_of(INDEX)).parquet(f"{folder}/index")
    shards = index.groupBy("shard").agg(F.sum("n_tokens").alias("shard_tokens"))  # a row a shard
    before = Window.orderBy("shard").rowsBetween(Window.unboundedPreceding, -1)
    base = shards.select("shard", F.coalesce(F.sum("shard_tokens").over(before), F.lit(0)).alias("base"))
    return index.join(base, "shard").withColumn("start", F.col("base") + F.col("start_in_shard")).drop("base")


def read_records(index: DataFrame, folder: str, keep: list[str] | None = None) -> DataFrame:
    """index's rows, in its own order, with their ids (array<bigint>) read from the shards; reads that adjoin are one read."""
    ship_package(index.sparkSession)
    kept = [c for c in (index.columns if keep is None else keep) if c != "ids"]
    used = list(dict.fromkeys([*kept, "shard", "offset", "size"]))
    src = index.select(*used)
    schema = T.StructType([*src.select(*kept).schema.fields, *struct_of({"ids": "array<bigint>"}).fields])
    at_of = [used.index(c) for c in ("shard", "offset", "size")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, top = _open(folder)
        handle, opened = None, None

        def fetch(rows):
            nonlocal handle, opened
            shard, first = rows[0][0], rows[0][1]
            if opened != shard:
                handle, opened = store.open_input_file(f"{top}/shard-{shard:06d}.rec"), shard
            data = memoryview(handle.read_at(rows[-1][1] + rows[-1][2] - first, first))
            return [unpack_ids(unframe(data, offset - first)[0]) for _, offset, _ in rows]

        for whole in batches:
            for batch in slices(whole):
                places = list(zip(*(batch.column(i).to_pylist() for i in at_of)))
                ids, run_of, length = [], [], 0
                for p in places:
                    if run_of and (p[0] != run_of[-1][0] or p[1] != run_of[-1][1] + run_of[-1][2] or length + p[2] > FETCH_BYTES):
                        ids += fetch(run_of)
                        run_of, length = [], 0
                    run_of.append(p)
                    length += p[2]
                if run_of:
                    ids += fetch(run_of)
                offsets = np.zeros(len(ids) + 1, np.int32)
                np.cumsum([len(x) for x in ids], out=offsets[1:])
                values = pa.array(np.concatenate(ids).astype(np.int64) if ids else np.zeros(0, np.int64))
                yield pa.RecordBatch.from_arrays([*(batch.column(used.index(c)) for c in kept), pa.ListArray.from_arrays(pa.array(offsets), values)], names=[*kept, "ids"])

    return src.mapInArrow(run, schema)


def in_file_order(index: DataFrame, partitions: int | None = None) -> DataFrame:
    """For a read of everything: whole shards to tasks, records in their order."""
    return index.repartition(partitions or shuffle_partitions(index.sparkSession), "shard").sortWithinPartitions("shard", "offset")


def shuffled(index: DataFrame, seed: int, partitions: int | None = None) -> DataFrame:
    """For a shuffled read: records dealt out at random by seed, in a random order."""
    draw = F.xxhash64(F.lit(seed), "shard", "record")
    return index.repartition(partitions or shuffle_partitions(index.sparkSession), draw).sortWithinPartitions(draw)


def checksum_rows(records: DataFrame) -> DataFrame:
    """ids_crc32 of each row's ids: unsigned CRC-32 of them as little-endian unsigned 32-bit integers."""

    def make():
        def work(column: pa.Array) -> list[pa.Array]:
            at = column.offsets.to_numpy().astype(np.int64)
            raw = column.values.to_numpy(zero_copy_only=False)[at[0] : at[-1]].astype("<u4").tobytes()
            ends = (4 * (at - at[0])).tolist()
            return [pa.array([zlib.crc32(raw[a:b]) for a, b in zip(ends, ends[1:])], pa.int64())]

        return work

    return append_columns(records, make, ["ids"], {"ids_crc32": "bigint"}, [c for c in records.columns if c != "ids"])
