"""Bucket weights: how likely each vertex is the start of a trial, from an order.

A vertex's bucket holds the connected k-sets of which it is the first in the order. It is empty unless the vertex
has k vertices in its component among those after it. Weights are d^(k-1) of non-empty buckets.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from graphletlab.operators.graph import Graph, forward_degrees, ranked_arcs
from graphletlab.operators.orders import TASK_EDGES, TooLarge, _in_one_task, batched_order, budgeted_order, exact_order, measured_theta
from graphletlab.plans.ledger import Ledger, acceptance_constant
from graphletlab.session import write_scratch


def top_neighbors(arcs: DataFrame, k: int) -> DataFrame:
    """v, nbr: each vertex's k-1 neighbours that come last in the order, as (rank, v). The limit acts before the shuffle too."""
    w = Window.partitionBy("src").orderBy(F.desc("dst_rank"))
    kept = arcs.withColumn("at", F.row_number().over(w)).where(F.col("at") <= k - 1)
    return kept.groupBy(F.col("src").alias("v")).agg(F.collect_list(F.struct(F.col("dst_rank").alias("rank"), F.col("dst").alias("v"))).alias("nbr"))  # k-1 at most


def _reach(roots: DataFrame, near: DataFrame, k: int, steps: int) -> DataFrame:
    """v of the roots (v, rank) that reach k vertices at or after their rank over near (src, dst, dst_rank) in so many steps.

    A root that has k is done; sets never hold more than the k they need and their last additions.
    """
    state = roots.select(F.col("v").alias("root"), "rank", F.array("v").alias("reached"))
    done = None
    for _ in range(steps):
        grown = state.select("root", "rank", "reached", F.explode("reached").alias("src")).join(near, "src", "left").withColumn("new", F.when(F.col("dst_rank") >= F.col("rank"), F.col("dst")))
        state = grown.groupBy("root", "rank").agg(F.first("reached").alias("old"), F.collect_set("new").alias("new")).select("root", "rank", F.array_union("old", "new").alias("reached"))
        state = write_scratch(state.withColumn("enough", F.size("reached") >= k), "reach")
        found = state.where("enough").select(F.col("root").alias("v"))
        done = found if done is None else done.unionByName(found)
        state = state.where("not enough").select("root", "rank", "reached")
    return done


def nonempty_bfs(arcs: DataFrame, order: DataFrame, k: int) -> DataFrame:
    """v of non-empty buckets, by k-1 expansions over the whole graph: the baseline with a pass a step."""
    return _reach(order.select("v", "rank"), arcs.select("src", "dst", "dst_rank"), k, k - 1)


def nonempty_one_pass(arcs: DataFrame, forward: DataFrame, k: int) -> DataFrame:
    """v of non-empty buckets, from one pass: degrees among later vertices settle all with d >= k-1; the others are expanded over the
    kept neighbours only. That is exact: a reached vertex with k-1 neighbours in range has all its kept ones in range, and makes k with
    them; one with fewer has kept them all."""
    sure = forward.where(F.col("d") >= k - 1).select("v")
    rest = forward.where((F.col("d") >= 1) & (F.col("d") < k - 1)).select("v", "rank")
    near = top_neighbors(arcs, k).select(F.col("v").alias("src"), F.explode("nbr").alias("n")).select("src", F.col("n.v").alias("dst"), F.col("n.rank").alias("dst_rank"))
    return sure.unionByName(_reach(rest, near, k, k - 1))


def nonempty_union_find(g: Graph, order: DataFrame, k: int, edge_budget: int = TASK_EDGES) -> DataFrame:
    """The same in one task: vertices join from the last rank back, and components know their sizes."""
    if g.m > edge_budget:
        raise TooLarge(f"{g.m} edges exceed the budget of {edge_budget}")

    def work(src, dst, v, rank):
        place = dict(zip(v.tolist(), rank.tolist()))
        near: dict[int, list[int]] = {}
        for a, b in zip(src.tolist(), dst.tolist()):
            first, later = (a, b) if place[a] < place[b] else (b, a)
            near.setdefault(first, []).append(later)
        parent, size, out = {}, {}, []

        def find(x):
            while parent[x] != x:
                parent[x] = parent[parent[x]]
                x = parent[x]
            return x

        for x in sorted(place, key=place.get, reverse=True):
            parent[x], size[x] = x, 1
            for y in near.get(x, []):
                a, b = find(x), find(y)
                if a != b:
                    parent[b] = a
                    size[a] += size[b]
            if size[find(x)] >= k:
                out.append(x)
        return pa.table({"v": pa.array(out, pa.int64())})

    return _in_one_task(g.edges, order.select("v", F.col("rank").alias("x")), work, "v bigint")


@dataclass
class Prepared:
    """What sampling needs of a graph: ranked arcs, buckets (v, rank, d, nonempty, b, p), and scalars."""

    arcs: DataFrame
    buckets: DataFrame
    k: int
    eps: float
    z: int
    gamma: float
    ledger: Ledger

    @property
    def meta(self) -> DataFrame:
        spark = self.arcs.sparkSession
        return spark.createDataFrame([(self.k, float(self.eps), str(self.z), self.gamma)], "k int, eps double, z string, gamma double").withColumn("z", F.col("z").cast("decimal(38,0)"))


def weigh(forward: DataFrame, nonempty: DataFrame, k: int) -> DataFrame:
    """v, rank, d, nonempty, b."""
    full = forward.join(nonempty.select("v", F.lit(True).alias("has")), "v", "left").withColumn("nonempty", F.coalesce("has", F.lit(False)))
    b = F.lit(1).cast("decimal(38,0)")
    for _ in range(k - 1):
        b = (b * F.col("d").cast("decimal(19,0)")).cast("decimal(38,0)")
    return full.select("v", "rank", "d", "nonempty", F.when(F.col("nonempty"), b).otherwise(F.lit(0).cast("decimal(38,0)")).alias("b"))


def bucket_weights(g: Graph, order: DataFrame, k: int, eps: float, gamma_mode: str = "bound", ledger: Ledger | None = None) -> Prepared:
    """Weights, their sum, probabilities and the share with which every graphlet is accepted.

    gamma_mode: `bound` trusts the order's guarantee at eps; `measured` takes the order's realised theta instead, for fewer rejections
    or for orders without a guarantee. Weights whose sum exceeds 38 digits need a smaller k.
    """
    ledger = ledger or Ledger("weights")
    if gamma_mode == "measured":
        eps = 1 / measured_theta(g, order) - 1
    arcs = write_scratch(ranked_arcs(g, order), "ranked-arcs")
    forward = forward_degrees(g, order)
    own = write_scratch(weigh(forward, nonempty_one_pass(arcs, forward, k), k), "buckets")
    ledger.logical_passes += 1
    ledger.full_scans += 1
    z = int(own.agg(F.sum("b")).first()[0] or 0)
    ledger.hold(g.n, k, kept_neighbours=True)
    gamma = 1 / (z * acceptance_constant(k, eps)) if z else math.inf
    buckets = own.withColumn("p", F.lit(0.0) if not z else F.col("b").cast("double") / F.lit(float(z)))
    return Prepared(arcs, buckets, k, eps, z, gamma, ledger)


def preprocess(g: Graph, k: int, eps: float, order: str = "budgeted", seed: int = 1, edge_budget: int | None = None, gamma_mode: str = "bound") -> Prepared:
    """Order, then weights. order: `batched`, `budgeted` or `exact`."""
    if order == "batched":
        table, ledger = batched_order(g, eps, seed, edge_budget if edge_budget is not None else TASK_EDGES)
    elif order == "budgeted":
        table, ledger = budgeted_order(g, eps, edge_budget)
    else:
        table, ledger = exact_order(g), Ledger("exact order", logical_passes=1, full_scans=1)
    return bucket_weights(g, write_scratch(table, "order"), k, eps, gamma_mode, ledger)


def bucket_of(members: list[int], rank: dict[int, int]) -> int:
    """The vertex whose bucket holds a graphlet: its first in the order."""
    return min(members, key=rank.__getitem__)
