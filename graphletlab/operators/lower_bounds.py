"""The problems behind the space bounds, as queries: nearly largest degrees, set disjointness, one-way chains."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphletlab.functions.draws import h48
from graphletlab.operators.graph import Graph, to_arcs
from graphletlab.plans.ledger import message_bits


def approx_max_degree(g: Graph, alpha: float = 1.0) -> DataFrame:
    """v, deg: the least vertex with at least alpha of the largest degree."""
    top = g.vertices.agg(F.max("deg").alias("top"))
    return g.vertices.crossJoin(top).where(F.col("deg") >= alpha * F.col("top")).agg(F.min(F.struct("v", "deg")).alias("x")).select("x.v", "x.deg")  # with one row


def sketched_max_degree(g: Graph, share: float, seed: int) -> DataFrame:
    """v, sampled: the vertex with most edges in a sample of them, which is nearly of the largest degree; the state is the sample's."""
    kept = g.edges.where(h48(seed, "sketch", F.col("src"), F.col("dst")) < int(share * (1 << 48)))
    return to_arcs(kept).groupBy(F.col("src").alias("v")).agg(F.count("*").alias("sampled")).orderBy(F.desc("sampled"), "v").limit(1)


def disjointness_instance(rows: DataFrame, player: str, item: str) -> DataFrame:
    """player, item: each player's set."""
    return rows.select(F.col(player).alias("player"), F.col(item).alias("item")).distinct()


def promise_instance(sets: DataFrame, common: int | None) -> DataFrame:
    """The same players with pairwise disjoint sets (an item goes to its least player), and one common item if asked for."""
    disjoint = sets.groupBy("item").agg(F.min("player").alias("player")).select("player", "item")
    if common is None:
        return disjoint
    return disjoint.where(F.col("item") != common).unionByName(sets.select("player").distinct().withColumn("item", F.lit(common).cast("bigint")))


def disjoint_test(sets: DataFrame) -> DataFrame:
    """Items that all players hold."""
    players = sets.agg(F.count_distinct("player").alias("players"))
    held = sets.groupBy("item").agg(F.count_distinct("player").alias("n"))
    return held.crossJoin(players).where("n = players").select("item")  # with one row


def degree_gadget(sets: DataFrame, leaves: int = 1) -> DataFrame:
    """Edges of our own reduction: an item is tied to a vertex of each player who holds it, so that a common item has the largest degree."""
    return sets.select(F.col("item").cast("bigint").alias("src"), (F.lit(10_000_000_000) + F.pmod(F.xxhash64("player", "item"), F.lit(1 << 40))).cast("bigint").alias("dst")).distinct()


def chain_cost(sets: DataFrame) -> int:
    """Bits of a one-way chain in which each player passes on what all so far hold; 64 bits an item."""
    players = [r["player"] for r in sets.select("player").distinct().orderBy("player").collect()]  # a row a player
    states, left = [], None
    for p in players:
        own = sets.where(F.col("player") == p).select("item")
        left = own if left is None else left.intersect(own)
        states.append(64 * left.count())
    return message_bits(states)
