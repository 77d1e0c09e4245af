"""What samples and exact sets are used for: distributions, feature vectors, kernels, clusters, and accuracy of samples."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from graphletlab.operators.exact import type_of


def typed(samples: DataFrame, k: int | None = None) -> DataFrame:
    """Adds type to rows with s and e, of size k if given."""
    return samples.withColumn("type", type_of("s", "e", k))


def graphlet_distribution(typed_sets: DataFrame) -> DataFrame:
    """type, n, freq."""
    n = typed_sets.groupBy("type").agg(F.count("*").alias("n"))
    return n.crossJoin(n.agg(F.sum("n").alias("total"))).select("type", "n", (F.col("n") / F.col("total")).alias("freq"))  # with one row


def feature_vector(typed_sets: DataFrame, group: str, types: list[str], n: str | None = None) -> DataFrame:
    """group and a column of relative frequency for each type; n: how many sets a row stands for, if not one."""
    counts = typed_sets.groupBy(group).pivot("type", types).agg(F.sum(n) if n else F.count("*")).na.fill(0)
    total = sum((F.col(t) for t in types), F.lit(0))
    return counts.select(group, *[(F.col(t) / F.greatest(total, F.lit(1))).alias(t) for t in types])


def node_graphlet_features(typed_sets: DataFrame, types: list[str]) -> DataFrame:
    """v and how many graphlets of each type hold it: a node attribute."""
    return typed_sets.select(F.explode("s").alias("v"), "type").groupBy("v").pivot("type", types).count().na.fill(0)


def vertex_sequence_matrix(typed_sets: DataFrame, sequence: DataFrame, types: list[str]) -> DataFrame:
    """For an ordered sequence of vertices (place, v): a row of type counts at each place, zero where none was sampled."""
    features = node_graphlet_features(typed_sets, types)
    return sequence.join(features, "v", "left").na.fill(0, types).select("place", "v", F.array(*types).alias("row"))


def graphlet_kernel(vectors: DataFrame, group: str, types: list[str]) -> DataFrame:
    """Dot products of all pairs of groups' vectors; groups are few."""
    a, b = vectors.select(F.col(group).alias("a"), F.array(*types).alias("x")), vectors.select(F.col(group).alias("b"), F.array(*types).alias("y"))
    return a.join(b, F.col("a") <= F.col("b")).select("a", "b", F.aggregate(F.zip_with("x", "y", lambda p, q: p * q), F.lit(0.0), lambda s, v: s + v).alias("kernel"))


def cluster_clients(vectors: DataFrame, group: str, types: list[str], within: float) -> DataFrame:
    """group and cluster: groups whose distributions differ by less than `within` in L1 fall together, by connected components."""
    from graphletlab.operators.components import connected_components
    from graphletlab.session import write_scratch

    named = vectors.withColumn("x", F.array(*types)).withColumn("id", F.row_number().over(Window.orderBy(group)).cast("bigint"))  # a row a client
    a, b = named.select(F.col("id").alias("a"), "x"), named.select(F.col("id").alias("b"), F.col("x").alias("y"))
    near = a.join(b, F.col("a") < F.col("b")).where(F.aggregate(F.zip_with("x", "y", lambda p, q: F.abs(p - q)), F.lit(0.0), lambda s, v: s + v) < within).select("a", "b")
    parts = connected_components(write_scratch(near, "near-clients"))
    return named.join(parts, named["id"] == parts["v"], "left").select(group, F.coalesce("component", "id").alias("cluster"))


def estimate_count(accepted: int, trials: int, gamma: float, z: float = 1.96) -> tuple[float, float, float]:
    """Graphlets in the graph by the share of accepted trials, with a binomial interval."""
    p = accepted / max(trials, 1)
    half = z * math.sqrt(max(p * (1 - p), 1e-300) / max(trials, 1))
    return p / gamma, max(0.0, p - half) / gamma, (p + half) / gamma


def l1_error(sampled: DataFrame, exact: DataFrame) -> float:
    """Of two distributions (type, freq)."""
    both = sampled.select("type", F.col("freq").alias("x")).join(exact.select("type", F.col("freq").alias("y")), "type", "full")
    return float(both.agg(F.sum(F.abs(F.coalesce("x", F.lit(0.0)) - F.coalesce("y", F.lit(0.0))))).first()[0] or 0.0)


def total_variation(sampled: DataFrame, exact: DataFrame) -> float:
    return l1_error(sampled, exact) / 2


def chi_square(observed: DataFrame, expected_each: float, cells: int) -> float:
    """Of counts (n) over equally likely cells, absent cells included."""
    r = observed.agg(F.sum(F.pow(F.col("n") - expected_each, 2) / expected_each).alias("x"), F.count("*").alias("seen")).first()
    return float((r["x"] or 0.0) + (cells - r["seen"]) * expected_each)
