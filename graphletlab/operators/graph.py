"""Simple undirected graphs as edge tables, and the passes over them."""

from __future__ import annotations

from dataclasses import dataclass
from functools import cached_property

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from graphletlab.session import shuffle_partitions, write_scratch


def canonicalize(df: DataFrame, a: str = "src", b: str = "dst") -> DataFrame:
    """Edges src < dst, once each: directions, loops, repeats and null ends go."""
    x, y = F.col(a).cast("bigint"), F.col(b).cast("bigint")
    return df.where(x != y).select(F.least(x, y).alias("src"), F.greatest(x, y).alias("dst")).dropDuplicates()


def to_arcs(edges: DataFrame) -> DataFrame:
    """Both directions of every edge, from one scan."""
    return edges.select(F.explode(F.array(F.struct("src", "dst"), F.struct(F.col("dst").alias("src"), F.col("src").alias("dst")))).alias("arc")).select("arc.src", "arc.dst")


@dataclass
class Graph:
    """edges: src < dst, distinct. vertices: v, if some have no edge."""

    edges: DataFrame
    isolated: DataFrame | None = None

    @cached_property
    def arcs(self) -> DataFrame:
        return to_arcs(self.edges)

    @cached_property
    def vertices(self) -> DataFrame:
        """v, deg."""
        return degrees(self)

    @cached_property
    def m(self) -> int:
        return self.edges.count()

    @cached_property
    def n(self) -> int:
        return self.vertices.count()

    def written(self, name: str = "edges") -> "Graph":
        """The same graph with its edges in a table: what several passes read should not be computed each time."""
        return Graph(write_scratch(self.edges, name), self.isolated)

    def with_degrees(self) -> "Graph":
        """Puts its vertices' degrees into a table, once: what counts and streams them afterwards reads that."""
        if "_written_degrees" not in self.__dict__:
            self._written_degrees = self.vertices = write_scratch(self.vertices, "vertices")
        return self


def degrees(g: Graph) -> DataFrame:
    """v, deg of every vertex."""
    own = g.arcs.groupBy(F.col("src").alias("v")).agg(F.count("*").alias("deg"))
    if g.isolated is None:
        return own
    rest = g.isolated.select(F.col("v").cast("bigint").alias("v")).distinct().join(own, "v", "left_anti").withColumn("deg", F.lit(0).cast("bigint"))
    return own.unionByName(rest)


def max_degree(g: Graph) -> int:
    return g.vertices.agg(F.max("deg")).first()[0] or 0


def graph_stats(g: Graph) -> DataFrame:
    """One row: n, m, max_deg, avg_deg, density."""
    s = g.vertices.agg(F.count("*").alias("n"), F.coalesce((F.sum("deg") / 2).cast("bigint"), F.lit(0).cast("bigint")).alias("m"), F.coalesce(F.max("deg"), F.lit(0).cast("bigint")).alias("max_deg"))
    return s.select("n", "m", "max_deg", F.round(2 * F.col("m") / F.greatest("n", F.lit(1)), 9).alias("avg_deg"), F.round(2 * F.col("m") / F.greatest(F.col("n") * (F.col("n") - 1), F.lit(1)), 9).alias("density"))


def induced(edges: DataFrame, ids: DataFrame) -> DataFrame:
    """Edges with both ends among ids (v)."""
    return edges.join(ids.select(F.col("v").alias("src")), "src", "left_semi").join(ids.select(F.col("v").alias("dst")), "dst", "left_semi").select("src", "dst")


def remove(edges: DataFrame, ids: DataFrame) -> DataFrame:
    """Edges with no end among ids (v)."""
    return edges.join(ids.select(F.col("v").alias("src")), "src", "left_anti").join(ids.select(F.col("v").alias("dst")), "dst", "left_anti").select("src", "dst")


def global_rank(df: DataFrame, order: list, name: str = "rank", partitions: int | None = None) -> DataFrame:
    """Adds each row's place (from 0) in a total order: sorted range partitions, numbered inside, with sums of sizes before them."""
    spark = df.sparkSession
    n = partitions or shuffle_partitions(spark)
    parts = write_scratch(df.repartitionByRange(n, *order).withColumn("__part", F.spark_partition_id()), "ranges")
    sizes = parts.groupBy("__part").agg(F.count("*").alias("__size"))  # a row a partition
    before = sizes.select("__part", F.coalesce(F.sum("__size").over(Window.orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("__before"))
    own = F.row_number().over(Window.partitionBy("__part").orderBy(*order))
    return parts.withColumn("__own", own).join(F.broadcast(before), "__part").withColumn(name, (F.col("__before") + F.col("__own") - 1).cast("bigint")).drop("__part", "__own", "__before")


def ranked_arcs(g: Graph, order: DataFrame) -> DataFrame:
    """src, src_rank, dst, dst_rank of both directions: made once after the order, and read by every later pass."""
    r = order.select("v", "rank")
    one = g.edges.join(r.select(F.col("v").alias("src"), F.col("rank").alias("src_rank")), "src").join(r.select(F.col("v").alias("dst"), F.col("rank").alias("dst_rank")), "dst")
    both = F.array(F.struct("src", "src_rank", "dst", "dst_rank"), F.struct(F.col("dst").alias("src"), F.col("dst_rank").alias("src_rank"), F.col("src").alias("dst"), F.col("src_rank").alias("dst_rank")))
    return one.select(F.explode(both).alias("a")).select("a.src", "a.src_rank", "a.dst", "a.dst_rank")


def numbered_arcs(arcs: DataFrame) -> DataFrame:
    """Ranked arcs with pos: a neighbour's place in its list, latest in the order first."""
    w = Window.partitionBy("src").orderBy(F.desc("dst_rank"))
    return arcs.withColumn("pos", (F.row_number().over(w) - 1).cast("bigint"))


def forward_degrees(g: Graph, order: DataFrame) -> DataFrame:
    """v, rank, d: the degree of each vertex among itself and those after it."""
    r = order.select("v", "rank")
    own = g.edges.join(r.select(F.col("v").alias("src"), F.col("rank").alias("a")), "src").join(r.select(F.col("v").alias("dst"), F.col("rank").alias("b")), "dst")
    d = own.groupBy(F.when(F.col("a") < F.col("b"), F.col("src")).otherwise(F.col("dst")).alias("v")).agg(F.count("*").alias("d"))
    return r.join(d, "v", "left").select("v", "rank", F.coalesce("d", F.lit(0)).cast("bigint").alias("d"))


def suffix_neighbors(arcs: DataFrame, u: int, from_rank: int) -> DataFrame:
    """w: neighbours of u at or after a rank."""
    return arcs.where((F.col("src") == u) & (F.col("dst_rank") >= from_rank)).select(F.col("dst").alias("w"))


def count_at_least(arcs: DataFrame, requests: DataFrame) -> DataFrame:
    """requests (z, threshold) with n_at_least: z's neighbours of that rank or later. One sort answers all thresholds.

    Arcs and requests of a vertex lie in one sorted run; a running count of arcs, latest rank first, is the answer at each request.
    """
    a = arcs.select(F.col("src").alias("z"), F.col("dst_rank").alias("threshold"), F.lit(1).cast("bigint").alias("is_arc"))
    r = requests.select("z", "threshold").distinct().withColumn("is_arc", F.lit(0).cast("bigint"))
    w = Window.partitionBy("z").orderBy(F.desc("threshold"), F.desc("is_arc")).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return a.join(r.select("z").distinct(), "z", "left_semi").unionByName(r).withColumn("n_at_least", F.sum("is_arc").over(w)).where("is_arc = 0").drop("is_arc")


def fetch_position(numbered: DataFrame, requests: DataFrame) -> DataFrame:
    """requests (…, z, pos) with the neighbour w that stands there."""
    return requests.join(numbered.select(F.col("src").alias("z"), "pos", F.col("dst").alias("w"), F.col("dst_rank").alias("w_rank")), ["z", "pos"])
