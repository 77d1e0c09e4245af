"""The surface for users: one object that prepares a graph and samples it, and SQL functions."""

from __future__ import annotations

import hashlib

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T
from pyspark.sql.functions import udtf

from graphletlab.functions.growth import adjacency_mask, growth_probability, type_name
from graphletlab.operators import buckets, sampling
from graphletlab.operators.graph import Graph, canonicalize
from graphletlab.operators.orders import TASK_EDGES, TooLarge
from graphletlab.plans.ledger import Ledger
from graphletlab.session import ship_package


class GraphletSampler:
    """Uniform samples of connected induced k-vertex subgraphs.

    order: `budgeted`, `batched` or `exact`; schedule: `one_pass`, `two_pass`, `indexed` or `naive`; budget: edges that the order may hold.
    """

    def __init__(self, k: int, eps: float = 0.5, order: str = "budgeted", schedule: str = "indexed", budget: int | None = None, seed: int = 1, gamma_mode: str = "bound"):
        if k < 3:
            raise ValueError("k must be at least 3")
        self.k, self.eps, self.order, self.schedule, self.budget, self.seed, self.gamma_mode = k, eps, order, schedule, budget, seed, gamma_mode
        self.prepared: buckets.Prepared | None = None
        self.ledger = Ledger("all")

    def prepare(self, graph: Graph | DataFrame) -> GraphletSampler:
        """graph: a Graph, or any table with src and dst."""
        g = graph if isinstance(graph, Graph) else Graph(canonicalize(graph))
        ship_package(g.edges.sparkSession)
        self.prepared = buckets.preprocess(g.written(), self.k, self.eps, self.order, self.seed, self.budget, self.gamma_mode)
        self.ledger.add(self.prepared.ledger)
        return self

    def sample(self, trials: int, first_trial: int = 0) -> DataFrame:
        return sampling.sample(self._ready(), trials, self.seed, self.schedule, first_trial, self.ledger)

    def sample_until(self, target: int = 100) -> DataFrame:
        out, ledger = sampling.sample_until(self._ready(), target, self.seed, self.schedule)
        self.ledger.add(ledger)
        return out

    def _ready(self) -> buckets.Prepared:
        if self.prepared is None:
            raise RuntimeError("prepare() comes first")
        return self.prepared


class _EdgeRows:
    """Gathers the rows (src, dst) of a table argument; for graphs that fit a task."""

    def __init__(self):
        self.edges: set[tuple[int, int]] = set()
        self.rest: tuple = ()

    def gather(self, row, *rest) -> None:
        a, b = row["src"], row["dst"]
        self.rest = rest
        if a is not None and b is not None and a != b:
            self.edges.add((min(a, b), max(a, b)))
            if len(self.edges) > TASK_EDGES:
                raise TooLarge(f"more than {TASK_EDGES} edges for one task")

    def arrays(self):
        e = np.array(sorted(self.edges), np.int64).reshape(-1, 2)
        return e[:, 0], e[:, 1]


class EnumerateGraphlets(_EdgeRows):
    """enumerate_graphlets(table(select src, dst ...) with single partition, k): s, the members of every connected set of k vertices."""

    def eval(self, row, k: int):
        self.gather(row, k)

    def terminate(self):
        if not self.edges:
            return
        near: dict[int, set[int]] = {}
        for a, b in self.edges:
            near.setdefault(a, set()).add(b)
            near.setdefault(b, set()).add(a)
        sets = {frozenset((v,)) for v in near}
        for _ in range(self.rest[0] - 1):
            sets = {s | {w} for s in sets for z in s for w in near[z] if w not in s}
        for s in sets:
            yield (sorted(s),)


class SampleGraphlets(_EdgeRows):
    """sample_graphlets(table(select src, dst ...) with single partition, k, eps, accepted, seed): trial, s of so many accepted trials."""

    def eval(self, row, k: int, eps: float, accepted: int, seed: int):
        self.gather(row, k, float(eps), accepted, seed)

    def terminate(self):
        if self.edges:
            k, eps, accepted, seed = self.rest
            yield from sampling.local_sample(*self.arrays(), k, accepted, seed, eps=eps)


def register_sql(spark: SparkSession) -> None:
    """SQL functions h48(text), graphlet_type(members, edges), growth_prob(start, members, degrees, edges), and table functions
    enumerate_graphlets(table, k), sample_graphlets(table, k, eps, accepted, seed) for graphs that fit a task."""
    ship_package(spark)
    spark.udtf.register("enumerate_graphlets", udtf(EnumerateGraphlets, returnType="s array<bigint>"))
    spark.udtf.register("sample_graphlets", udtf(SampleGraphlets, returnType="trial bigint, s array<bigint>"))
    spark.udf.register("h48", lambda s: None if s is None else int(hashlib.md5(s.encode()).hexdigest()[:12], 16), T.LongType())

    def graphlet_type(s, e):
        return type_name(len(s), adjacency_mask(list(s), [(x["a"], x["b"]) for x in e]))

    spark.udf.register("graphlet_type", graphlet_type, T.StringType())
    spark.udf.register("growth_prob", lambda v, s, d, e: growth_probability(v, list(s), dict(zip(s, d)), [(x["a"], x["b"]) for x in e]), T.DoubleType())
