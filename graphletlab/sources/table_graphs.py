"""Graphs that the given tables hold."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from graphletlab.functions.draws import under
from graphletlab.operators.bit_orders import gnp_bits
from graphletlab.operators.graph import Graph, canonicalize
from graphletlab.session import shuffle_partitions

#: Share of pairs of the dense random graph.
DENSE_SHARE = 0.8
#: Ids of one side of a bipartite graph, or of a level, are shifted by this.
SHIFT = 1_000_000_000


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_key(rows: DataFrame, key: str, vertex: str) -> DataFrame:
    """Pairs of vertices that occur together under a key."""
    own = rows.select(F.col(key).alias("k"), F.col(vertex).cast("bigint").alias("x")).distinct()
    return own.join(own.select("k", F.col("x").alias("y")), "k").where("x < y").select(F.col("x").alias("src"), F.col("y").alias("dst")).distinct()


def bipartite(rows: DataFrame, left: str, right: str) -> DataFrame:
    return rows.select(F.col(left).cast("bigint").alias("src"), (F.col(right) + SHIFT).cast("bigint").alias("dst")).distinct()


def gnp_hash(ids: DataFrame, p: float, seed: str = "dense") -> DataFrame:
    """Each pair of ids (v) with probability p, by a draw of the pair."""
    a, b = ids.select(F.col("v").alias("src")), ids.select(F.col("v").alias("dst"))
    a = a.repartition(shuffle_partitions(ids.sparkSession))  # a few ids are many pairs
    return a.join(b, F.col("src") < F.col("dst")).where(under(int(p * (1 << 48)), seed, F.col("src"), F.col("dst")) if p < 1 else F.lit(True))


def dense_ids(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _table(spark, sf_dir, "supplier").select(F.col("s_suppkey").cast("bigint").alias("v"))


def dense_bits(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The dense random graph as rows of bits, in a table."""
    return gnp_bits(dense_ids(spark, sf_dir), DENSE_SHARE)


def table_graph(spark: SparkSession, sf_dir: str, name: str) -> Graph:
    t = lambda x: _table(spark, sf_dir, x)
    lines = lambda: t("lineitem")
    if name == "copart":
        return Graph(shared_key(lines(), "l_orderkey", "l_partkey"))
    if name == "copart_r":
        return Graph(shared_key(lines().where("l_returnflag = 'R'"), "l_orderkey", "l_partkey"))
    if name == "cosupp":
        return Graph(shared_key(lines(), "l_orderkey", "l_suppkey"))
    if name == "cosupp_rf":
        return Graph(shared_key(lines().where("l_returnflag = 'R' and l_linestatus = 'F'"), "l_orderkey", "l_suppkey"))
    if name == "dense08":
        return Graph(gnp_hash(dense_ids(spark, sf_dir), DENSE_SHARE))
    if name == "cust_supp":
        return Graph(bipartite(t("orders").join(lines(), F.col("o_orderkey") == F.col("l_orderkey")), "o_custkey", "l_suppkey"))
    if name == "order_part":
        return Graph(bipartite(lines(), "l_orderkey", "l_partkey"))
    if name == "part_supp":
        return Graph(bipartite(lines(), "l_partkey", "l_suppkey"))
    if name == "user_next":
        return Graph(user_next(t("events")))
    if name == "geo_tree":
        up = lambda rows, child, parent, a, b: rows.select((F.col(child) + a * SHIFT).cast("bigint").alias("src"), (F.col(parent) + b * SHIFT).cast("bigint").alias("dst"))
        tree = up(t("customer"), "c_custkey", "c_nationkey", 4, 2).unionByName(up(t("supplier"), "s_suppkey", "s_nationkey", 3, 2)).unionByName(up(t("nation"), "n_nationkey", "n_regionkey", 2, 1))
        return Graph(canonicalize(tree))
    if name == "page_link":
        links = t("pages").select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]+)"'), 1)).alias("href")).distinct()
        return Graph(links.select(F.col("page_id").cast("bigint").alias("src"), (F.lit(SHIFT) + F.pmod(F.crc32(F.col("href").cast("binary")), F.lit(SHIFT))).cast("bigint").alias("dst")).distinct())
    if name == "emb_knn":
        return Graph(nearest_neighbours(t("embeddings"), 5))
    if name == "doc_shingle":
        return Graph(held_shared(shared_members(placed_grams(t("documents"), "doc_id", "text", 5), "g"), "g"))
    if name == "bench_doc":
        grams = lambda rows, key: word_grams(rows, key, "text", 8).distinct()
        docs, items = grams(t("documents"), "doc_id"), grams(t("benchmark"), "item_id")
        return Graph(docs.join(items.select(F.col("v").alias("item"), "gram"), "gram").select(F.col("v").alias("src"), (F.col("item") + SHIFT).cast("bigint").alias("dst")).distinct())
    if name == "conv_role":
        words = t("conversations").select(F.col("conv_id").cast("bigint").alias("v"), F.posexplode(F.split(F.lower("text"), r"\s+")).alias("pos", "w"))
        return Graph(held_shared(shared_members(words, "w"), "w"))
    raise KeyError(name)


NAMES = ("copart_r", "copart", "cosupp_rf", "cosupp", "dense08", "cust_supp", "order_part", "part_supp", "user_next", "geo_tree", "page_link", "emb_knn", "doc_shingle", "bench_doc", "conv_role")


def user_next(events: DataFrame) -> DataFrame:
    """Users who follow each other in the stream of events. The one order over all events is made by days, each day seeing the next day's first event."""
    rows = events.select("ts", "event_id", F.col("user_id").cast("bigint").alias("u"), F.to_date("ts").alias("day"))
    first = rows.groupBy("day").agg(F.min_by("u", F.struct("ts", "event_id")).alias("first_u"))
    after = first.select("day", F.lead("first_u").over(Window.orderBy("day")).alias("next_day_u"))  # a row a day
    w = Window.partitionBy("day").orderBy("ts", "event_id")
    pairs = rows.withColumn("nxt", F.lead("u").over(w)).join(F.broadcast(after), "day").select("u", F.coalesce("nxt", "next_day_u").alias("nxt"))
    return canonicalize(pairs, "u", "nxt")


def word_grams(rows: DataFrame, key: str, text: str, n: int) -> DataFrame:
    """v, gram: every run of n words. The words are a column of their own, so that the text is split once and not for every run."""
    words = rows.select(F.col(key).cast("bigint").alias("v"), F.split(F.col(text), r"\s+").alias("ws")).where(F.size("ws") >= n)
    return words.select("v", F.explode(F.transform(F.sequence(F.lit(1), F.size("ws") - n + 1), lambda i: F.array_join(F.slice("ws", i, n), " "))).alias("gram"))


def placed_grams(rows: DataFrame, key: str, text: str, n: int) -> DataFrame:
    """v, pos, g: every run of n words by its first word's place from 1, and its hash of 64 bits."""
    words = rows.select(F.col(key).cast("bigint").alias("v"), F.split(F.col(text), r"\s+").alias("ws")).where(F.size("ws") >= n)
    placed = words.select("v", F.posexplode(F.transform(F.sequence(F.lit(1), F.size("ws") - n + 1), lambda i: F.xxhash64(F.array_join(F.slice("ws", i, n), " ")))).alias("at", "g"))
    return placed.select("v", (F.col("at") + 1).cast("bigint").alias("pos"), "g")


def shared_members(rows: DataFrame, key: str) -> DataFrame:
    """key, v, pos, first_v, first_pos, n_holders: each vertex and its first place of every key that two vertices or more hold, however
    many, with the smallest of them. As many rows as the input's at most, where pairs would be their square; shuffled once, by the key.
    """
    held = Window.partitionBy(key)
    own = rows.repartition(key).groupBy(key, "v").agg(F.min("pos").alias("pos"))
    out = own.select(key, "v", "pos", F.min(F.struct("v", "pos")).over(held).alias("first"), F.count("*").over(held).alias("n_holders"))
    return out.where("n_holders >= 2").select(key, "v", "pos", F.col("first.v").alias("first_v"), F.col("first.pos").alias("first_pos"), "n_holders")


def held_shared(members: DataFrame, key: str) -> DataFrame:
    """Vertices tied to what they share, whose ids are negative hashes: two vertices share a key if they are two steps apart."""
    return members.select(F.xxhash64(key).bitwiseOR(F.lit(-(1 << 63))).alias("src"), F.col("v").alias("dst")).distinct()


def shared_shingles(docs: DataFrame, n: int, most: int) -> DataFrame:
    """Documents that share a run of n words which at most `most` documents hold; `shared_members` has the runs that more hold."""
    grams = word_grams(docs, "doc_id", "text", n).select("v", F.xxhash64("gram").alias("g")).distinct()
    rare = grams.groupBy("g").agg(F.count("*").alias("n")).where(F.col("n").between(2, most)).select("g")
    return shared_key(grams.join(rare, "g"), "g", "v")


def nearest_neighbours(embeddings: DataFrame, k: int) -> DataFrame:
    """Each vector tied to its k nearest by cosine; one side is broadcast, so this is for tables within the broadcast limit."""
    e = embeddings.select(F.col("vec_id").cast("bigint").alias("v"), F.transform("embedding", lambda x: x.cast("double")).alias("e"))
    norm = lambda c: F.sqrt(F.aggregate(F.col(c), F.lit(0.0), lambda s, x: s + x * x))
    unit = e.withColumn("norm", norm("e")).where("norm > 0").select("v", F.transform("e", lambda x: x / F.col("norm")).alias("e"))
    pairs = unit.join(unit.select(F.col("v").alias("w"), F.col("e").alias("f")), F.col("v") != F.col("w"))
    sim = pairs.select("v", "w", F.aggregate(F.zip_with("e", "f", lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x).alias("sim"))
    best = sim.withColumn("r", F.row_number().over(Window.partitionBy("v").orderBy(F.desc("sim"), "w"))).where(F.col("r") <= k)
    return canonicalize(best, "v", "w")
