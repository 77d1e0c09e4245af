"""Where queries register, with their DuckDB texts, and the graphs that most of them read."""

from __future__ import annotations

from collections.abc import Callable
from functools import wraps

from pyspark.sql import DataFrame, SparkSession

from graphletlab.operators import orders as od
from graphletlab.operators.graph import Graph
from graphletlab.session import ship_package, write_scratch
from graphletlab.sources.table_graphs import table_graph

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
SPARSE, MID, DENSE = "copart_r", "cosupp_rf", "dense08"
SEED, TRIALS = 7, 400


def query(sql: str | None = None, name: str | None = None):
    def add(f):
        key = name or f.__name__

        @wraps(f)
        def run(spark, sf_dir):
            ship_package(spark)  # workers import the library's functions
            return f(spark, sf_dir)

        QUERIES[key] = run
        if sql:
            ORACLES[key] = " ".join(sql.split())
        return f

    return add


def graph_of(spark: SparkSession, sf_dir: str, name: str) -> Graph:
    return table_graph(spark, sf_dir, name).written(name)


def static_of(spark: SparkSession, sf_dir: str, name: str) -> tuple[Graph, DataFrame]:
    g = graph_of(spark, sf_dir, name)
    return g, write_scratch(od.static_degree_order(g), "static-order")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
