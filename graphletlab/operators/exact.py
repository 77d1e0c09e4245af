"""Exact counts: by enumeration, and for three and four vertices by closed forms over degrees, triangles and common neighbours."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphletlab.functions.growth import graphlet_type_udf, signature_type
from graphletlab.operators import bit_graph
from graphletlab.operators.graph import Graph, to_arcs
from graphletlab.session import ship_package, write_scratch

TYPES4 = ("claw", "path", "paw", "cycle", "diamond", "clique")


def wedges(g: Graph) -> DataFrame:
    """centre, a, b (a < b): paths of two edges, whether closed or not."""
    arcs = g.arcs.select(F.col("src").alias("centre"), F.col("dst").alias("a"))
    return arcs.join(arcs.withColumnRenamed("a", "b"), "centre").where("a < b")


def triangles(g: Graph) -> DataFrame:
    """a < b < c. Each edge is led from its end of smaller degree, so that hubs lead few."""
    d = g.vertices.select("v", "deg")
    e = g.edges.join(d.select(F.col("v").alias("src"), F.col("deg").alias("x")), "src").join(d.select(F.col("v").alias("dst"), F.col("deg").alias("y")), "dst")
    src_first = F.struct(F.col("x"), F.col("src")) < F.struct(F.col("y"), F.col("dst"))
    led = e.select(F.when(src_first, F.col("src")).otherwise(F.col("dst")).alias("u"), F.when(src_first, F.col("dst")).otherwise(F.col("src")).alias("w"))
    pairs = led.join(led.withColumnRenamed("w", "w2"), "u").where("w < w2")
    closed = pairs.join(g.edges.select(F.col("src").alias("w"), F.col("dst").alias("w2")), ["w", "w2"])
    s = F.array_sort(F.array("u", "w", "w2"))
    return closed.select(s[0].alias("a"), s[1].alias("b"), s[2].alias("c"))


def enumerate_graphlets(g: Graph, k: int) -> DataFrame:
    """s (sorted): every connected set of k vertices, once. Sets grow by a neighbour of a member; equal ones meet by their sorted array."""
    arcs = write_scratch(g.arcs, "arcs")
    sets = g.edges.select(F.array("src", "dst").alias("s"))
    for _ in range(k - 2):
        grown = sets.withColumn("src", F.explode("s")).join(arcs, "src").where(~F.array_contains("s", F.col("dst")))
        sets = grown.select(F.array_sort(F.concat("s", F.array("dst"))).alias("s")).distinct()
    return sets


def with_edges(sets: DataFrame, g: Graph, k: int | None = None) -> DataFrame:
    """Adds e and type to sets; k, if all have that size, spares sets of up to four the Python function."""
    ship_package(sets.sparkSession)
    pairs = sets.select("s", F.explode("s").alias("src")).select("s", "src", F.explode("s").alias("dst")).where("src < dst")
    edges = pairs.join(g.edges, ["src", "dst"]).groupBy("s").agg(F.collect_list(F.struct(F.col("src").alias("a"), F.col("dst").alias("b"))).alias("e"))
    return edges.withColumn("type", type_of("s", "e", k))


def type_of(s: str, e: str, k: int | None = None):
    """The name of a graphlet: by sorted degrees up to four vertices, by the canonical form beyond."""
    degree = F.transform(F.col(s), lambda v: F.size(F.filter(F.col(e), lambda x: (x["a"] == v) | (x["b"] == v))))
    signature = F.array_join(F.transform(F.array_sort(degree), lambda d: d.cast("string")), "")
    if k is not None and k <= 4:
        return signature_type(signature)
    return F.when(F.size(s) <= 4, signature_type(signature)).otherwise(graphlet_type_udf(s, e))


def _big(column: str):
    """A count as a decimal, so that products of three stay whole."""
    return F.col(column).cast("decimal(12,0)")


def _total(terms, parts: int, name: str):
    """The sum of whole terms, divided by a number that divides it; up to 38 digits."""
    total = F.coalesce(F.sum(terms.cast("decimal(38,0)")), F.lit(0)).cast("decimal(38,0)")
    return (total / F.lit(parts)).cast("decimal(38,0)").alias(name)


def exact_counts(g: Graph, k: int) -> DataFrame:
    """type, n_graphlets (bigint; beyond that an error, not a wrong number) for k of 3 and 4, without enumerating sets of four but cliques.
    The terms of a dense graph that fits tasks as bits come from there, where its triangles are never a table."""
    g = Graph(write_scratch(g.edges, "edges"))
    if k == 4 and bit_graph.fits(g):
        return _four(g, bit_graph.four_sums(g))
    tri = write_scratch(triangles(g), "triangles")
    d = g.vertices.select("v", "deg")
    two = d.agg(_total(_big("deg") * (_big("deg") - 1), 2, "pairs"), _total(_big("deg") * (_big("deg") - 1) * (_big("deg") - 2), 6, "claws"))
    if k == 3:
        both = two.crossJoin(tri.agg(F.count("*").alias("t")))
        return both.select(F.explode(F.array(F.struct(F.lit("triangle").alias("type"), F.col("t").alias("n_graphlets")), F.struct(F.lit("wedge").alias("type"), (F.col("pairs") - 3 * F.col("t")).cast("bigint").alias("n_graphlets")))).alias("x")).select("x.type", "x.n_graphlets")
    if k != 4:
        raise ValueError("closed forms cover three and four vertices")
    of_edge = tri.select(F.explode(F.array(F.struct(F.col("a").alias("src"), F.col("b").alias("dst")), F.struct(F.col("a").alias("src"), F.col("c").alias("dst")), F.struct(F.col("b").alias("src"), F.col("c").alias("dst")))).alias("x")).groupBy("x.src", "x.dst").agg(F.count("*").alias("t"))
    diamonds = of_edge.agg(_total(_big("t") * (_big("t") - 1), 2, "dd"))
    of_vertex = tri.select(F.explode(F.array("a", "b", "c")).alias("v")).groupBy("v").agg(F.count("*").alias("t"))
    paws = of_vertex.join(d, "v").agg(_total(_big("t") * (_big("deg") - 2), 1, "ww"))
    ends = g.edges.join(d.select(F.col("v").alias("src"), F.col("deg").alias("x")), "src").join(d.select(F.col("v").alias("dst"), F.col("deg").alias("y")), "dst")
    paths = ends.agg(_total((_big("x") - 1) * (_big("y") - 1), 1, "pp"))
    common = wedges(g).groupBy("a", "b").agg(F.count("*").alias("c")).agg(_total(_big("c") * (_big("c") - 1), 4, "c2"))
    # four vertices all joined: two triangles on a, b whose tips are joined
    tips = tri.select("a", "b", F.col("c").alias("src")).join(tri.select("a", "b", F.col("c").alias("dst")), ["a", "b"]).where("src < dst").join(g.edges, ["src", "dst"])
    cliques = tips.agg(F.count("*").alias("kk"))
    row = two.crossJoin(tri.agg(F.count("*").alias("tt"))).crossJoin(diamonds).crossJoin(paws).crossJoin(paths).crossJoin(common).crossJoin(cliques)  # single rows
    row = row.withColumn("clique", F.col("kk")).withColumn("diamond", F.col("dd") - 6 * F.col("kk")).withColumn("cycle", F.col("c2") - F.col("diamond") - 3 * F.col("kk"))
    row = row.withColumn("paw", F.col("ww") - 4 * F.col("diamond") - 12 * F.col("kk")).withColumn("claw", F.col("claws") - F.col("paw") - 2 * F.col("diamond") - 4 * F.col("kk"))
    row = row.withColumn("path", F.col("pp") - 3 * F.col("tt") - 2 * F.col("paw") - 4 * F.col("cycle") - 6 * F.col("diamond") - 12 * F.col("kk"))
    return row.select(F.explode(F.array(*[F.struct(F.lit(t).alias("type"), F.col(t).cast("bigint").alias("n_graphlets")) for t in TYPES4])).alias("x")).select("x.type", "x.n_graphlets")


def _four(g: Graph, s: dict[str, int]) -> DataFrame:
    """The closed forms over whole numbers: induced sets from those that also sit in fuller ones."""
    clique = s["cliques"]
    diamond = s["diamonds"] - 6 * clique
    cycle, paw = s["cycles"] - diamond - 3 * clique, s["paws"] - 4 * diamond - 12 * clique
    claw = s["degrees_3"] - paw - 2 * diamond - 4 * clique
    path = s["paths"] - 2 * paw - 4 * cycle - 6 * diamond - 12 * clique
    return g.edges.sparkSession.createDataFrame(list(zip(TYPES4, (claw, path, paw, cycle, diamond, clique))), "type string, n_graphlets bigint")


def n_graphlets(g: Graph, k: int) -> int:
    return exact_counts(g, k).agg(F.sum("n_graphlets")).first()[0] if k in (3, 4) else enumerate_graphlets(g, k).count()


__all__ = ["TYPES4", "enumerate_graphlets", "exact_counts", "n_graphlets", "to_arcs", "triangles", "type_of", "wedges", "with_edges"]
