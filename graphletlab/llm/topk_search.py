"""Exact top-k by inner product, by threshold aggregation without random access.

Candidates are dealt into blocks. In a block every dimension has a list of its vectors sorted by that component. For a
query, lists are read from the end that its own component favours, all to the same depth; each vector has a
lower bound (what is seen of it, and each unseen list's least contribution) and an upper one (each unseen list's
frontier instead). A vector whose upper bound falls below the bar is out, and those never seen go together. Once few are
left, or the lists are at their end, the rest of the lists is read for these alone, which resolves their scores.

The bar is the k-th best score that is known: first the query's k-th best among a sample of SEED candidates, which any
result must reach; then, as a task goes from block to block, the k-th best of all its blocks so far, or of lower bounds in this one.
So no block is read as if it were the first. Queries go to the tasks of candidates in rounds of QUERY_BYTES at most,
and a task keeps k rows for each: candidates are moved once, and what leaves is k rows for each query and task.

Components become floor(256 * x). Vectors that are null, empty or hold a null or non-finite component take no part; neither do pairs of
vectors of different lengths. Rows with one id and one vector count once. Rows with one id and several vectors are candidates
of their own and queries of their own, ranked apart; no row with the query's id is its candidate. Ties go to the smaller id. Fewer
candidates than k give fewer rows. Components must be below 2^28 in size, so that sums fit into 64 bits.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from graphletlab.llm.batches import append_columns, struct_of, whole_runs
from graphletlab.session import ship_package, shuffle_partitions, write_scratch

#: Candidates of a block, about; those of the sample; bytes of queries that go to the tasks at once; steps in which lists are read.
BLOCK, SEED, QUERY_BYTES, STEPS = 4096, 16384, 64 << 20, 8
FOUND = {"query_no": "bigint", "query_id": "bigint", "vec_id": "bigint", "score": "bigint", "entries_read": "bigint"}


class SortedLists:
    """A block's lists: values (a list a dimension, rising), and the vectors' components.

    All lists are read to one depth, so an entry has been read if what it gives reaches the list's frontier (entries that tie with
    it count as read); what has been read is added up for all vectors at once.
    """

    def __init__(self, ids: np.ndarray, x: np.ndarray):
        order = np.argsort(ids, kind="stable")
        self.ids, self.x = ids[order], np.ascontiguousarray(x[order].T)
        self.values = np.sort(self.x, axis=1)
        self.largest = int(np.abs(self.values).max(initial=0))
        self._as: dict = {np.int64: self.x}

    def _components(self, bound: int) -> np.ndarray:
        """Components in the smallest kind of number in which sums up to bound stay whole."""
        kind = np.float32 if bound < 1 << 24 else np.float64 if bound < 1 << 53 else np.int64
        if kind not in self._as:
            self._as[kind] = self.x.astype(kind)
        return self._as[kind]

    def frontier(self, w: np.ndarray, depth: int) -> np.ndarray:
        """What the entry that is read last gives, for each list read to a depth."""
        return np.where(w >= 0, self.values[:, len(self.ids) - depth], self.values[:, depth - 1]) * w

    def _depth(self, w: np.ndarray, bar: int) -> int:
        """The depth from which on, by the frontiers, no vector that is still unseen reaches bar."""
        lo, hi = 1, len(self.ids)
        while lo < hi:
            mid = (lo + hi) // 2
            lo, hi = (lo, mid) if self.frontier(w, mid).sum() < bar else (mid + 1, hi)
        return lo

    def top(self, query_id: int, w: np.ndarray, k: int, bar: int | None = None) -> tuple[np.ndarray, np.ndarray, int]:
        """Ids and scores of the k best that reach bar, best first, and the entries read before no more than a few were left."""
        n = len(self.ids)
        x = self._components(self.largest * int(np.abs(w).max(initial=0)) * (len(w) + 1))
        gives = x * w.astype(x.dtype)[:, None]
        least = (np.where(w >= 0, self.values[:, 0], self.values[:, -1]) * w).astype(x.dtype)[:, None]
        alive = np.ones(n, bool)
        alive[np.searchsorted(self.ids, query_id) : np.searchsorted(self.ids, query_id, "right")] = False
        here = None  # places of those that are left, once some are out
        depth, to, left = 0, self._depth(w, bar) if bar is not None else -(-n // STEPS), int(alive.sum())
        while depth < n and left > 4 * k:
            frontier = self.frontier(w, to).astype(x.dtype)[:, None]
            high = np.maximum(gives, frontier).sum(0)  # unseen entries give their frontier at most
            stay = alive if here is None else np.ones(len(here), bool)
            if bar is not None:
                stay = stay & (high >= bar)
            stay = np.flatnonzero(stay)
            here, gives, high = stay if here is None else here[stay], gives[:, stay], high[stay]
            if len(here) > 4 * k:
                low = np.where(gives >= frontier, gives, least).sum(0)
                best = int(np.partition(low, len(here) - k)[len(here) - k])
                if bar is None or best > bar:
                    bar, stay = best, np.flatnonzero(high >= best)
                    here, gives = here[stay], gives[:, stay]
            left, depth, to = len(here), to, min(n, to + -(-n // STEPS))
        if here is None:
            here = np.flatnonzero(alive)
            gives = gives[:, here]
        scores = gives.sum(0).astype(np.int64)  # the rest of the lists, read for these alone
        if bar is not None:
            reach = scores >= bar
            here, scores = here[reach], scores[reach]
        order = np.lexsort((self.ids[here], -scores))[:k]
        return self.ids[here[order]], scores[order], depth * int(np.count_nonzero(w))


def integer_vectors(df: DataFrame, vec_id: str = "vec_id", embedding: str = "embedding", scale: int = 256) -> DataFrame:
    """vec_id, dim, x (array<bigint>) of the vectors that take part, each pair of id and vector once."""
    sound = F.forall(F.col("e"), lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) != float("inf")))
    rows = df.select(F.col(vec_id).cast("bigint").alias("vec_id"), F.col(embedding).cast("array<double>").alias("e")).where(F.col("vec_id").isNotNull() & F.col("e").isNotNull() & (F.size("e") > 0))
    return rows.where(sound).select("vec_id", F.size("e").alias("dim"), F.transform("e", lambda x: F.floor(x * scale)).alias("x")).distinct()


def _matrix(ids: pa.Array, x: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    ids, x = (c.combine_chunks() if isinstance(c, pa.ChunkedArray) else c for c in (ids, x))
    return ids.to_numpy(), x.flatten().to_numpy(zero_copy_only=False).reshape(len(ids), -1)


def _bars(queries: DataFrame, candidates: DataFrame, k: int, seed: int) -> DataFrame:
    """queries with bar: the k-th best score among `seed` candidates (null if there are fewer), and query_no."""
    rows = candidates.orderBy(F.xxhash64(F.lit("seed"), "vec_id"), "vec_id").limit(seed).toArrow()  # seed rows, whatever the input
    sample = {d.as_py(): _matrix(*(rows.filter(pc.equal(rows.column("dim"), d)).column(c).combine_chunks() for c in ("vec_id", "x"))) for d in rows.column("dim").unique()}
    shared = queries.sparkSession.sparkContext.broadcast(sample)

    def make():
        def bar(i: int, w: np.ndarray):
            ids, x = shared.value.get(len(w), (np.zeros(0, np.int64), None))
            some = np.flatnonzero(ids != i)
            return int(np.partition(x[some] @ w, len(some) - k)[len(some) - k]) if len(some) >= k else None

        def work(ids: pa.Array, xs: pa.Array) -> list[pa.Array]:
            return [pa.array([bar(i, np.array(w, np.int64)) for i, w in zip(ids.to_pylist(), xs.to_pylist())], pa.int64())]

        return work

    return append_columns(queries, make, ["vec_id", "x"], {"bar": "bigint"}).withColumn("query_no", F.monotonically_increasing_id())


def partial_top_k(queries: DataFrame, candidates: DataFrame, k: int, block: int = BLOCK, seed: int = SEED, query_bytes: int = QUERY_BYTES) -> DataFrame:
    """FOUND: each query's k best of every task's candidates, as far as they reach its bar, and on one of its rows the entries read. candidates: as integer_vectors() gives them."""
    spark = queries.sparkSession
    ship_package(spark)
    candidates = write_scratch(candidates, "vectors")
    queries = write_scratch(_bars(queries, candidates, k, seed), "vector-queries")
    size = queries.agg(F.count("*").alias("n"), F.sum(F.col("dim") + 4).alias("words")).first()
    blocks, rounds = max(1, -(-candidates.count() // block)), max(1, -(-8 * (size["words"] or 0) // query_bytes))
    dealt = candidates.select(F.pmod(F.xxhash64(F.lit("block"), "vec_id"), F.lit(blocks)).alias("block"), F.col("dim").cast("bigint").alias("dim"), "vec_id", "x")
    dealt = dealt.repartitionByRange(min(blocks, shuffle_partitions(spark)), "block").sortWithinPartitions("block", "dim")
    found = None
    for part in range(rounds):
        rows = queries.where(F.pmod(F.xxhash64(F.lit("round"), "query_no"), F.lit(rounds)) == part).select("query_no", "vec_id", "bar", "x").toArrow()  # about query_bytes
        numbers = [rows.column(c).to_pylist() for c in ("query_no", "vec_id", "bar")]
        shared = spark.sparkContext.broadcast(list(zip(numbers[0], numbers[1], [x.values.to_numpy() for x in rows.column("x")], numbers[2])))

        def search(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            best: dict[int, tuple] = {}
            for batch, starts in whole_runs(batches, 2):
                for a, b in zip(starts, starts[1:]):
                    lists = SortedLists(*_matrix(batch.column(2).slice(a, b - a), batch.column(3).slice(a, b - a)))
                    for no, i, w, bar in shared.value:
                        if len(w) != len(lists.values):
                            continue
                        ids, scores, bar, read = best.get(no) or (np.zeros(0, np.int64), np.zeros(0, np.int64), bar, 0)
                        more, more_scores, n = lists.top(i, w, k, bar)
                        ids, scores = np.concatenate([ids, more]), np.concatenate([scores, more_scores])
                        order = np.lexsort((ids, -scores))[:k]
                        if len(order) == k:
                            bar = int(scores[order[-1]]) if bar is None else max(bar, int(scores[order[-1]]))
                        best[no] = (ids[order], scores[order], bar, read + n)
            rows = [(no, i, c, s, r if not at else 0) for no, i, *_ in shared.value if no in best for ids, scores, _, r in [best[no]] for at, (c, s) in enumerate(zip(ids.tolist(), scores.tolist()))]
            columns = zip(*rows) if rows else [[]] * len(FOUND)
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in columns], names=list(FOUND))

        own = dealt.mapInArrow(search, struct_of(FOUND))
        found = own if found is None else found.unionByName(own)
    return found


def top_k(queries: DataFrame, candidates: DataFrame, k: int, block: int = BLOCK, seed: int = SEED, query_bytes: int = QUERY_BYTES) -> DataFrame:
    """query_id, rank, vec_id, score. Both inputs as integer_vectors() gives them; a query's own id is no candidate."""
    order = Window.partitionBy("query_no").orderBy(F.desc("score"), "vec_id")
    found = partial_top_k(queries, candidates, k, block, seed, query_bytes)
    return found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
