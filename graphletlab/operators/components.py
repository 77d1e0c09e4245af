"""Connected components of an edge table, by alternating star contractions over tables; what is left is finished in one task once it is small."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphletlab.session import ship_package, write_scratch

#: Edges (16 bytes each) that one task may finish.
TASK_EDGES = 1_000_000


def _finish(edges: DataFrame) -> DataFrame:
    """Every edge (a, b) as (a, least vertex of its component) and every such vertex's other ends likewise, in one task."""
    ship_package(edges.sparkSession)

    def work(table: pa.Table) -> pa.Table:
        parent: dict[int, int] = {}

        def find(x: int) -> int:
            root = x
            while parent.setdefault(root, root) != root:
                root = parent[root]
            while parent[x] != root:
                parent[x], x = root, parent[x]
            return root

        for a, b in zip(table.column("a").to_pylist(), table.column("b").to_pylist()):
            a, b = find(a), find(b)
            if a != b:
                parent[max(a, b)] = min(a, b)
        ends = [(v, find(v)) for v in list(parent)]
        ends = [e for e in ends if e[0] != e[1]]
        return pa.table({"a": pa.array([e[0] for e in ends], pa.int64()), "b": pa.array([e[1] for e in ends], pa.int64())})

    return edges.withColumn("task", F.lit(0)).groupBy("task").applyInArrow(work, "a bigint, b bigint")


def _large_star(edges: DataFrame) -> DataFrame:
    """Every neighbour above u is tied to the least of u and its neighbours."""
    both = edges.select(F.explode(F.array(F.struct(F.col("a").alias("u"), F.col("b").alias("v")), F.struct(F.col("b").alias("u"), F.col("a").alias("v")))).alias("e")).select("e.u", "e.v")
    least = both.groupBy("u").agg(F.min("v").alias("low")).select("u", F.least("u", "low").alias("m"))
    return both.where(F.col("v") > F.col("u")).join(least, "u").where(F.col("v") != F.col("m")).select(F.col("v").alias("a"), F.col("m").alias("b")).distinct()


def _small_star(edges: DataFrame) -> DataFrame:
    """u and its neighbours below are tied to the least of them. Edges come with a > b."""
    least = edges.groupBy("a").agg(F.min("b").alias("m"))
    down = edges.join(least, "a").where(F.col("b") != F.col("m")).select(F.col("b").alias("a"), F.col("m").alias("b"))
    return down.unionByName(least.select("a", F.col("m").alias("b"))).distinct()


def connected_components(edges: DataFrame, a: str = "a", b: str = "b", most_rounds: int = 60, task_edges: int = TASK_EDGES) -> DataFrame:
    """(v, component) of every vertex that has an edge to another; a component's name is its least vertex.

    Loops and null ends are dropped, directions don't matter. Rounds grow with the logarithm of the longest path.
    """
    now = edges.select(F.col(a).cast("bigint").alias("x"), F.col(b).cast("bigint").alias("y")).where(F.col("x") != F.col("y"))
    now = write_scratch(now.select(F.greatest("x", "y").alias("a"), F.least("x", "y").alias("b")).distinct(), "components")
    before = None
    for _ in range(most_rounds):
        if now.count() <= task_edges:
            now = write_scratch(_finish(now), "components")
            break
        now = write_scratch(_small_star(_large_star(now)), "components")
        state = tuple(now.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first())
        if state == before:
            break
        before = state
    else:
        raise RuntimeError(f"components have not settled after {most_rounds} rounds")
    roots = now.select(F.col("b").alias("v"), F.col("b").alias("component")).distinct()
    return now.select(F.col("a").alias("v"), F.col("b").alias("component")).unionByName(roots)
