"""Passages of many words that documents share, by a sparse suffix array.

Of a document's suffixes those at minimisers stay: in each window of MIN_WORDS words the run of KEY_WORDS words with
the least hash, so that equal windows keep equal suffixes, at equal places in them, wherever they occur. A kept suffix
has its first KEY_WORDS words' hash (its bucket) and its context: the words from the first to the last window that chose it.
1. Buckets that only one document holds go. Suffixes with one context, told by its hash, are copies: the first document stands for them, and the
   others' windows all repeat.
2. The suffixes that stand for others or themselves are sorted by bucket and words, and each is compared with the one before it:
   the words that they have in common from the minimiser to the right.
3. Matches are extended to the left and right. A window that begins o words left of its minimiser is held by two suffixes if they agree
   in o words to the left and MIN_WORDS - o to the right. In sorted order those that agree to the right are one run, cut where
   neighbours have fewer words in common; in a run, the chained hashes of o words to the left tell which agree there too.
   So a window is found also where it agrees with a suffix further away than the next one.
A bucket with more than BUCKET_ROWS contexts doesn't meet in one task: there each window is hashed as a whole and
equal hashes are grouped over all tasks, with the same result.

A window is repeated if several documents hold it; all but the one with the smallest id lose it. Words are runs of
other than ASCII white space. Null ids take no part; rows with equal ids are one document, told apart by text
hash when spans are cut. Null, empty and shorter texts have no windows. Extra columns don't matter.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphletlab.llm.batches import append_columns, as_bytes, emit_rows, struct_of, whole_runs
from graphletlab.llm.hashing import WordHashes, halves, mixed, runs
from graphletlab.session import ship_package, shuffle_partitions, write_scratch

#: Words of the shortest passage that counts; words of a key.
MIN_WORDS, KEY_WORDS = 50, 16
#: Contexts of a bucket that one task compares at most.
BUCKET_ROWS = 20_000
#: Ids that are broadcast at most (16 bytes each) to fetch texts.
BROADCAST_IDS = 500_000
_WORD = re.compile(rb"[^\x20\x09-\x0D]+")
SUFFIXES = {"key": "bigint", "r1": "bigint", "r2": "bigint", "doc_id": "bigint", "text_hash": "bigint", "at": "int", "first": "int", "last": "int"}
#: What is asked of a text: its suffixes, and the largest id among their copies.
ASKED = ["key", "at", "first", "last", "hi"]


def chosen(words: np.ndarray, min_words: int, key_words: int) -> list[tuple[int, int, int, int]]:
    """(key, place, first window, last window) of each kept suffix, in order."""
    if len(words) < min_words:
        return []
    keys = runs(words, key_words)
    width = min_words - key_words + 1
    place = np.lib.stride_tricks.sliding_window_view(keys, width).argmin(1) + np.arange(len(words) - min_words + 1)
    first = np.flatnonzero(np.r_[True, place[1:] != place[:-1]])
    last = np.r_[first[1:], len(place)] - 1
    at = place[first]
    return list(zip(keys[at].view(np.int64).tolist(), at.tolist(), first.tolist(), last.tolist()))


def sparse_suffixes(df: DataFrame, doc_id: str, text: str, min_words: int, key_words: int) -> DataFrame:
    """A row for each kept suffix."""

    def make():
        hashes = WordHashes()

        def work(ids: pa.Array, texts: pa.Array, column: pa.Array) -> list[pa.Array]:
            rows = []
            for i, t, data in zip(ids.to_pylist(), texts.to_pylist(), as_bytes(column)):
                words = hashes(data.split())
                raw = words.tobytes()
                for key, at, first, last in chosen(words, min_words, key_words):
                    r1, r2 = halves(xxhash.xxh3_128_digest(raw[8 * first : 8 * (last + min_words)], seed=at - first))
                    rows.append((key, r1, r2, i, t, at, first, last))
            columns = zip(*rows) if rows else [[]] * 8
            return [pa.array(c, k) for c, k in zip(columns, (*[pa.int64()] * 5, *[pa.int32()] * 3))]

        return work

    return emit_rows(_identified(df, doc_id, text), make, ["doc_id", "text_hash", "text"], SUFFIXES)


def _identified(df: DataFrame, doc_id: str, text: str) -> DataFrame:
    return df.where(F.col(doc_id).isNotNull() & F.col(text).isNotNull()).select(F.col(doc_id).cast("bigint").alias("doc_id"), F.xxhash64(F.col(text)).alias("text_hash"), F.col(text).alias("text"))


RANGES = {"doc_id": "bigint", "text_hash": "bigint", "first": "int", "last": "int", "is_first": "boolean"}


def _asked_texts(df: DataFrame, wanted: DataFrame, doc_id: str, text: str) -> DataFrame:
    """doc_id, text_hash, text, asked (the rows wanted of that text, as structs), a row a text."""
    by_doc = wanted.groupBy("doc_id", "text_hash").agg(F.collect_set(F.struct(*ASKED)).alias("asked"))  # no more than a document's suffixes
    docs = _identified(df, doc_id, text)
    ids = by_doc.select("doc_id").distinct()
    if ids.count() <= BROADCAST_IDS:
        docs = docs.join(F.broadcast(ids), "doc_id", "left_semi")
    return docs.dropDuplicates(["doc_id", "text_hash"]).join(by_doc, ["doc_id", "text_hash"])


def contexts_of(texts: DataFrame, min_words: int) -> DataFrame:
    """A row for each suffix asked: key, right (its words to the end of its last window, as bytes that sort as the words do), left
    (words before it back to its first window), doc_id, text_hash, at, first, last, hi."""

    def make():
        hashes = WordHashes()

        def work(ids: pa.Array, texts: pa.Array, column: pa.Array, asked: pa.Array) -> list[pa.Array]:
            rows = []
            for i, t, data, suffixes in zip(ids.to_pylist(), texts.to_pylist(), as_bytes(column), asked.to_pylist()):
                words = hashes(data.split())
                onward, back, n = words.astype(">u8").tobytes(), words[::-1].tobytes(), len(words)
                for x in suffixes:
                    at = x["at"]
                    rows.append((x["key"], onward[8 * at : 8 * (x["last"] + min_words)], back[8 * (n - at) : 8 * (n - x["first"])], i, t, at, x["first"], x["last"], x["hi"]))
            columns = zip(*rows) if rows else [[]] * 9
            return [pa.array(c, k) for c, k in zip(columns, (pa.int64(), pa.binary(), pa.binary(), pa.int64(), pa.int64(), *[pa.int32()] * 3, pa.int64()))]

        return work

    fields = {"key": "bigint", "right": "binary", "left": "binary", "doc_id": "bigint", "text_hash": "bigint", "at": "int", "first": "int", "last": "int", "hi": "bigint"}
    return emit_rows(texts, make, ["doc_id", "text_hash", "text", "asked"], fields)


def padded(column: pa.Array, kind: str, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Words of each row, as a table of `width` columns, and their numbers."""
    at = np.frombuffer(column.buffers()[1], np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    raw = np.frombuffer(column.buffers()[2], np.uint8)[at[0] : at[-1]] if at[-1] > at[0] else np.zeros(0, np.uint8)
    n = np.diff(at) // 8
    out = np.zeros((len(column), width), np.uint64)
    out[np.arange(width) < n[:, None]] = np.frombuffer(raw.tobytes(), kind)
    return out, n


def in_common(right: np.ndarray, n: np.ndarray) -> np.ndarray:
    """Words that each row of a sorted table has in common with the row before it, from the first word on."""
    same = np.zeros((len(right), right.shape[1] + 1), bool)
    same[1:, :-1] = (right[1:] == right[:-1]) & (np.arange(right.shape[1]) < np.minimum(n[1:], n[:-1])[:, None])
    return same.argmin(1)


def shared_windows(batch: pa.RecordBatch, min_words: int, key_words: int) -> np.ndarray:
    """Of suffixes in sorted order, whole buckets together, a table (suffix, o): 0, or if another document holds the window that
    begins o words to the left: 1 in the first document, 2 in others."""
    doc, hi = batch.column(3).to_numpy(), batch.column(8).to_numpy()
    at, first, last = (batch.column(k).to_numpy().astype(np.int64) for k in (5, 6, 7))
    right, n = padded(batch.column(1), ">u8", min_words)
    left, _ = padded(batch.column(2), "<u8", min_words - key_words)
    common = in_common(right, n)
    found = np.zeros((len(doc), min_words - key_words + 1), np.int8)
    chain = np.zeros(len(doc), np.uint64)
    for o in range(found.shape[1]):
        if o:
            chain = mixed(chain * np.uint64(3) ^ left[:, o - 1])
        rows = np.flatnonzero((at - o >= first) & (at - o <= last))
        if len(rows) < 1:
            continue
        run = np.cumsum(common < min_words - o)[rows]
        order = np.lexsort((chain[rows], run))
        rows, run = rows[order], run[order]
        new = np.concatenate([[True], (run[1:] != run[:-1]) | (chain[rows][1:] != chain[rows][:-1])])
        starts, group = np.flatnonzero(new), np.cumsum(new) - 1
        least, most = np.minimum.reduceat(doc[rows], starts), np.maximum.reduceat(hi[rows], starts)
        found[rows, o] = np.where((least < most)[group], np.where(doc[rows] == least[group], 1, 2), 0)
    return found


def extended_matches(suffixes: DataFrame, min_words: int, key_words: int) -> DataFrame:
    """RANGES of the windows of suffixes (as contexts_of() gives them) that several documents hold."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch, _ in whole_runs(batches, 1):
            found, at = shared_windows(batch, min_words, key_words), batch.column(5).to_numpy().astype(np.int64)
            columns = []
            for value in (1, 2):
                steps = np.diff(np.pad((found == value).astype(np.int8), ((0, 0), (1, 1))), axis=1)
                (row, nearest), (_, past) = np.nonzero(steps == 1), np.nonzero(steps == -1)  # a range of o: nearest to the minimiser, and past the furthest
                columns.append((row, at[row] - past + 1, at[row] - nearest, np.full(len(row), value == 1)))
            row, lo, hi, is_first = (np.concatenate(x) for x in zip(*columns))
            rows = pa.array(row)
            yield pa.RecordBatch.from_arrays([batch.column(3).take(rows), batch.column(4).take(rows), pa.array(lo, pa.int32()), pa.array(hi, pa.int32()), pa.array(is_first)], names=list(RANGES))

    ship_package(suffixes.sparkSession)
    dealt = suffixes.repartition(shuffle_partitions(suffixes.sparkSession), "key").sortWithinPartitions("key", "right")
    return dealt.mapInArrow(run, struct_of(RANGES))


def window_hashes(texts: DataFrame, min_words: int) -> DataFrame:
    """w1, w2, doc_id, text_hash, at, hi: every window of the suffixes asked."""

    def make():
        hashes = WordHashes()

        def work(ids: pa.Array, texts: pa.Array, column: pa.Array, asked: pa.Array) -> list[pa.Array]:
            rows = []
            for i, t, data, suffixes in zip(ids.to_pylist(), texts.to_pylist(), as_bytes(column), asked.to_pylist()):
                raw = hashes(data.split()).tobytes()
                for x in suffixes:
                    for at in range(x["first"], x["last"] + 1):
                        rows.append((*halves(xxhash.xxh3_128_digest(raw[8 * at : 8 * (at + min_words)])), i, t, at, x["hi"]))
            columns = zip(*rows) if rows else [[]] * 6
            return [pa.array(c, k) for c, k in zip(columns, (*[pa.int64()] * 4, pa.int32(), pa.int64()))]

        return work

    return emit_rows(texts, make, ["doc_id", "text_hash", "text", "asked"], {"w1": "bigint", "w2": "bigint", "doc_id": "bigint", "text_hash": "bigint", "at": "int", "hi": "bigint"})


def repeated_windows(df: DataFrame, doc_id: str = "doc_id", text: str = "text", min_words: int = MIN_WORDS, key_words: int = KEY_WORDS, bucket_rows: int = BUCKET_ROWS) -> DataFrame:
    """RANGES of windows that several documents hold; is_first: this document has the smallest id."""
    suffixes = write_scratch(sparse_suffixes(df, doc_id, text, min_words, key_words), "suffixes")
    bounds = [f(c).alias(f"{name}_{c}") for c in ("doc_id", "r1", "r2") for name, f in (("lo", F.min), ("hi", F.max))]
    keys = suffixes.groupBy("key").agg(*bounds).where("lo_doc_id != hi_doc_id").select("key", F.expr("lo_r1 != hi_r1 or lo_r2 != hi_r2").alias("several"))
    keys = write_scratch(keys, "shared-keys")  # from a table, so that the joins below can split a hot bucket
    shared = write_scratch(suffixes.join(keys, "key"), "shared-suffixes")
    contexts = write_scratch(shared.groupBy("key", "r1", "r2").agg(F.min("doc_id").alias("lo"), F.max("doc_id").alias("hi")), "contexts")
    judged = write_scratch(shared.join(contexts, ["key", "r1", "r2"]), "judged-suffixes")
    copies = judged.where("lo != hi and (doc_id != lo or not several)").select("doc_id", "text_hash", "first", "last", (F.col("doc_id") == F.col("lo")).alias("is_first"))
    standing = judged.where("doc_id = lo and several").select("doc_id", "text_hash", *ASKED)
    large = write_scratch(standing.groupBy("key").agg(F.count("*").alias("k")).where(F.col("k") > bucket_rows).select("key"), "large-buckets")  # no more than suffixes / bucket_rows
    some_large = not large.isEmpty()
    asked = standing.join(F.broadcast(large), "key", "left_anti") if some_large else standing
    found = copies.unionByName(extended_matches(contexts_of(_asked_texts(df, asked, doc_id, text), min_words), min_words, key_words))
    if not some_large:
        return found
    windows = write_scratch(window_hashes(_asked_texts(df, standing.join(F.broadcast(large), "key", "left_semi"), doc_id, text), min_words), "windows")
    met = windows.groupBy("w1", "w2").agg(F.min("doc_id").alias("lo"), F.max("hi").alias("hi")).where("lo != hi")  # hi: of all copies of a context, which its first document stands for
    return found.unionByName(windows.drop("hi").join(met, ["w1", "w2"]).select("doc_id", "text_hash", F.col("at").alias("first"), F.col("at").alias("last"), (F.col("doc_id") == F.col("lo")).alias("is_first")))


def merged(ranges: list[tuple[int, int]], min_words: int) -> list[tuple[int, int]]:
    """Word spans [start, end) that ranges of windows cover, joined where they touch."""
    out: list[list[int]] = []
    for first, last in sorted(ranges):
        if out and first <= out[-1][1]:
            out[-1][1] = max(out[-1][1], last + min_words)
        else:
            out.append([first, last + min_words])
    return [(a, b) for a, b in out]


def repeated_spans(df: DataFrame, doc_id: str = "doc_id", text: str = "text", min_words: int = MIN_WORDS, key_words: int = KEY_WORDS, bucket_rows: int = BUCKET_ROWS) -> DataFrame:
    """doc_id, text_hash, is_first, start_word, end_word of every maximal repeated passage; those that aren't first are what dedup cuts."""
    ranges = repeated_windows(df, doc_id, text, min_words, key_words, bucket_rows).groupBy("doc_id", "text_hash", "is_first").agg(F.collect_set(F.struct("first", "last")).alias("ranges"))  # no more than a document's windows

    def make():
        def work(ids: pa.Array, texts: pa.Array, flags: pa.Array, column: pa.Array) -> list[pa.Array]:
            rows = []
            for i, t, flag, found in zip(ids.to_pylist(), texts.to_pylist(), flags.to_pylist(), column.to_pylist()):
                rows += [(i, t, flag, a, b) for a, b in merged([(x["first"], x["last"]) for x in found], min_words)]
            columns = zip(*rows) if rows else [[]] * 5
            return [pa.array(c, k) for c, k in zip(columns, (pa.int64(), pa.int64(), pa.bool_(), pa.int32(), pa.int32()))]

        return work

    return emit_rows(ranges, make, ["doc_id", "text_hash", "is_first", "ranges"], {"doc_id": "bigint", "text_hash": "bigint", "is_first": "boolean", "start_word": "int", "end_word": "int"})


def cut_words(data: bytes, spans: list[tuple[int, int]]) -> bytes:
    """A text without the words of spans, each with the white space up to the next word."""
    starts = [m.start() for m in _WORD.finditer(data)]
    starts.append(len(data))
    out, at = [], 0
    for a, b in sorted(spans):
        out.append(data[at : starts[a]])
        at = starts[min(b, len(starts) - 1)]
    out.append(data[at:])
    return b"".join(out)


def cut_spans(df: DataFrame, spans: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """df with the passages of spans (not is_first) cut out of its texts; columns as they were."""
    lost = spans.where(~F.col("is_first")).groupBy(F.col("doc_id").alias("__id"), F.col("text_hash").alias("__hash")).agg(F.collect_list(F.struct("start_word", "end_word")).alias("__spans"))
    joined = df.withColumn("__th", F.xxhash64(F.col(text))).join(lost, (F.col(doc_id).cast("bigint") == F.col("__id")) & (F.col("__th") == F.col("__hash")), "left")

    def make():
        def work(column: pa.Array, found: pa.Array) -> list[pa.Array]:
            out = [x if s is None else cut_words(x.encode(), [(p["start_word"], p["end_word"]) for p in s]).decode("utf-8", "replace") for x, s in zip(column.to_pylist(), found.to_pylist())]
            return [pa.array(out, pa.string())]

        return work

    kept = [c for c in df.columns if c != text]
    return append_columns(joined, make, [text, "__spans"], {text: "string"}, kept).select(*df.columns)
