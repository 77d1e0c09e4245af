"""Counts from bits, and sets of three and four in tasks, against enumeration."""

import hashlib
from itertools import combinations

import numpy as np
import pytest
from pyspark.sql import Window
from pyspark.sql import functions as F

from graphletlab.functions.digests import first_48
from graphletlab.functions.draws import h48, under
from graphletlab.functions.growth import growth_probability
from graphletlab.operators import bit_graph as bg
from graphletlab.operators import bit_lists as bl
from graphletlab.operators import bit_orders as bo
from graphletlab.operators import buckets as bk
from graphletlab.operators import exact as ex
from graphletlab.operators import local_peel as lp
from graphletlab.operators import orders as od
from graphletlab.operators import pass_model as pm
from graphletlab.operators import triples as tr
from graphletlab.operators.compact import lists_of
from graphletlab.operators.graph import Graph
from graphletlab.plans import workloads as wl
from graphletlab.plans.catalog import QUERIES
from graphletlab.sources.table_graphs import gnp_hash, table_graph


def random_edges(n, share, seed):
    draw = np.random.default_rng(seed)
    return [(3 * a + 1, 3 * b + 1) for a, b in combinations(range(n), 2) if draw.random() < share]


@pytest.mark.parametrize("n,share", [(14, 0.9), (14, 0.3), (70, 0.8)])
def test_dense_counts_need_no_triangles(spark, monkeypatch, n, share):
    """Within and beyond a word of 64 bits, more and less than half of all pairs; the table of triangles is never made."""
    edges = random_edges(n, share, 5)
    g = Graph(spark.createDataFrame(edges, "src bigint, dst bigint"))
    with monkeypatch.context() as m:
        m.setattr(bg, "BIT_VERTICES", 0)
        want = {r["type"]: r["n_graphlets"] for r in ex.exact_counts(g, 4).collect()}
    assert want["clique"] == sum(all(p in set(edges) for p in combinations(s, 2)) for s in combinations(range(1, 3 * n, 3), 4)) if n < 20 else want["clique"] > 0
    monkeypatch.setattr(ex, "triangles", lambda g: pytest.fail("a table of triangles"))
    assert {r["type"]: r["n_graphlets"] for r in ex.exact_counts(g, 4).collect()} == want


def test_draws_compare_as_digits(spark):
    rows = spark.range(2000).select(under(1 << 46, "x", F.col("id")).alias("a"), (h48("x", F.col("id")) < (1 << 46)).alias("b"))
    assert rows.where("a <> b").count() == 0 and 300 < rows.where("a").count() < 700


def test_exact_weight_needs_no_table_of_arcs(spark, monkeypatch):
    g = Graph(spark.createDataFrame(random_edges(40, 0.2, 3), "src bigint, dst bigint"))
    want = bk.bucket_weights(g, od.exact_order(g), 4, 1.0).z
    monkeypatch.setattr(bk, "ranked_arcs", lambda *_: pytest.fail("a table of arcs"))
    assert pm.exact_weight(g, 4) == want


def test_sets_of_three_in_tasks(spark, monkeypatch):
    """Every connected set of three once, with its growth probability; and its type by its smallest vertex, with no set in a table."""
    monkeypatch.setattr(tr, "STEP", 50)
    edges = random_edges(17, 0.3, 8)
    near = {v: {x for e in edges for x in e if v in e and x != v} for v in {x for e in edges for x in e}}
    rank = {v: i for i, v in enumerate(sorted(near, key=lambda v: (-len(near[v]), v)))}
    want, types = {}, {}
    for s in combinations(sorted(near), 3):
        own = [e for e in edges if set(e) <= set(s)]
        if len(own) > 1:
            v = min(s, key=rank.get)
            want[s] = growth_probability(v, list(s), {u: sum(rank[w] >= rank[v] for w in near[u]) for u in s}, own)
            key = (s[0], "wedge" if len(own) == 2 else "triangle")
            types[key] = types.get(key, 0) + 1
    g = Graph(spark.createDataFrame(edges, "src bigint, dst bigint"))
    got = tr.growth_probabilities(g).collect()
    assert len(got) == len(want) and {(r["a"], r["b"], r["c"]): r["q"] for r in got} == pytest.approx(want)
    monkeypatch.setattr(ex, "enumerate_graphlets", lambda *_: pytest.fail("a table of sets"))
    assert {(r["v"], r["type"]): r["n"] for r in tr.counts_by_smallest(g).collect()} == types


@pytest.mark.parametrize("n,share,rows,columns", [(13, 0.3, 1024, 4096), (13, 0.7, 4, 5), (9, 1.0, 3, 2), (12, 0.1, 2, 3)])
def test_sets_of_four_beside_sets_of_three(spark, monkeypatch, n, share, rows, columns):
    """Within a block of neighbours and over several, against enumeration."""
    monkeypatch.setattr(tr, "ROWS", rows)
    monkeypatch.setattr(tr, "COLUMNS", columns)
    g = Graph(spark.createDataFrame(random_edges(n, share, 11), "src bigint, dst bigint")).written()
    want = {r["type"]: r["count"] for r in ex.with_edges(ex.enumerate_graphlets(g, 4), g, 4).groupBy("type").count().collect()}
    assert want and {t: c for t, c in tr.fours_by_type(g).items() if c} == want


def test_graphlet_types_lists_no_set(spark, sf_dir, monkeypatch):
    want = {r["type"]: r["n_graphlets"] for r in ex.exact_counts(table_graph(spark, sf_dir, "cosupp_rf"), 4).collect()}
    monkeypatch.setattr(ex, "enumerate_graphlets", lambda *_: pytest.fail("sets of four in a table"))
    assert {r["type"]: r["n"] for r in QUERIES["graphlet_types"](spark, sf_dir).collect()} == {t: n for t, n in want.items() if n}


def test_draws_of_many_numbers_at_once():
    """Numbers of every length, below zero too, and prefixes up to and beyond what one block of the digest holds."""
    for prefix in ("", "1:group:0:0:", "x" * 44, "x" * 60):
        v = [0, 9, 10, 99, 100, 12345, 10**9, 10**17, 10**18 - 1, 10**18, 2**63 - 1, -5, -(2**63), *range(0, 10**6, 61)]
        assert first_48(prefix, np.array(v)).tolist() == [int(hashlib.md5(f"{prefix}{x}".encode()).hexdigest()[:12], 16) for x in v]
    assert lp.groups_of(np.array([5, 70]), 3, 1, 2, 7).tolist() == [int(hashlib.md5(f"3:group:1:2:{v}".encode()).hexdigest()[:12], 16) % 7 for v in (5, 70)]


def test_lists_from_unordered_edges():
    edges = random_edges(20, 0.4, 2)
    src, dst = (np.array(x)[np.random.default_rng(1).permutation(len(edges))] for x in zip(*edges))
    lists = lists_of(src, dst)
    assert {(int(lists.ids[i]), int(lists.ids[j])) for i in range(lists.n) for j in lists.near(i)} == {e for a, b in zip(src.tolist(), dst.tolist()) for e in ((a, b), (b, a))}


@pytest.mark.parametrize("n,share", [(1, 0.8), (20, 0.05), (150, 0.8), (64, 1.0)])
def test_exact_order_of_a_dense_graph_from_bits(spark, monkeypatch, n, share):
    """Same pairs, order and later degrees as over a table of edges, whatever edges a task may hold; too many vertices are refused, not cut."""
    monkeypatch.setattr(bo, "DRAWN", 500)
    monkeypatch.setattr(bo, "BLOCK", 64)
    ids = spark.range(n).selectExpr("id * 7 + 95 as v")
    g, bits = Graph(gnp_hash(ids, share)).written(), bo.gnp_bits(ids.union(ids), share)
    order = bo.exact_order_bits(bits)
    assert sorted(map(tuple, order.collect())) == sorted(map(tuple, od.exact_order(g).collect()))
    shuffled = order.selectExpr("v", "(rank * 37) % 151 as rank").withColumn("rank", F.row_number().over(Window.orderBy("rank")) - 1)
    for ranks in (order, shuffled):
        assert sorted(map(tuple, bo.dominance_bits(bits, ranks).collect())) == sorted(map(tuple, od.dominance(g, ranks).select("v", "rank", "d", "later_max").collect()))
    with pytest.raises(od.TooLarge):
        bo.exact_order_bits(bits, most=n - 1)


def test_dense_order_needs_no_table_of_edges(spark, sf_dir, monkeypatch):
    monkeypatch.setattr(od, "exact_order", lambda *_: pytest.fail("a table of edges"))
    assert [tuple(r) for r in QUERIES["order_exact_check"](spark, sf_dir).collect()] == [(0,)]


@pytest.mark.parametrize("n,share", [(1, 0.8), (64, 1.0), (90, 0.02), (150, 0.8)])
def test_model_over_bits_is_that_over_lists(spark, monkeypatch, n, share):
    """Sizes, orders, passes and trials, with vertices that have no edge; the bound is on vertices, whatever edges there are."""
    monkeypatch.setattr(bl, "ADDED", 7)
    monkeypatch.setattr(bl, "PLACED", 16)
    monkeypatch.setattr(bl, "STEP", 64)
    monkeypatch.setattr(bo, "DRAWN", 500)
    ids = spark.range(n).selectExpr("id * 7 + 95 as v")
    g, bits = Graph(gnp_hash(ids, share)).written(), bl.bit_rows(bo.gnp_bits(ids.union(ids), share))
    assert (bits.ids, bits.n, bits.m) == (n, g.n, g.m)
    cases = [pm.Case(m, e, b, k=k, target=20, most_trials=500) for m in ("batched", "budgeted") for e, b, k in ((0.1, n // 2, 4), (1.0, n // 4, 5))]
    got, want = ([tuple(r)[:-1] for r in sorted(pm.run_cases(x, cases, edge_budget=e).collect(), key=lambda r: r["case"])] for x, e in ((bits, 0), (g, g.m)))
    assert got == want and (not g.m or any(r[1] > 1 for r in got))
    with pytest.raises(od.TooLarge):
        bl.over_bit_lists(bits, iter, "x int", most=n - 1)


def test_neighbours_by_rank_over_bits():
    edges = random_edges(150, 0.6, 4)
    lists = lists_of(*(np.array(x) for x in zip(*edges)))
    bits = bl.BitLists(lists.ids, np.zeros(0))
    bits.add(*(np.array(x) for x in zip(*edges)))
    order = np.random.default_rng(2).permutation(150)
    rank = np.argsort(order).astype(np.int32)
    assert bits.later_counts(rank).tolist() == lists.later_counts(rank).tolist()
    one, two = lists.by_rank(rank, order), bits.by_rank(rank, order)
    for v in (0, 63, 64, 149):
        a, b = one.of(v), two.of(v)
        assert [two.later(b, w) for w in range(150)] == [one.later(a, w) for w in range(150)]
        assert [two.has(b, w) for w in range(150)] == [one.has(a, w) for w in range(150)]
        assert [two.pick(b, x) for x in range(len(a))] == [one.pick(a, x) for x in range(len(a))]


def test_dense_passes_need_no_table_of_edges(spark, sf_dir, monkeypatch):
    monkeypatch.setattr(wl, "table_graph", lambda *_: pytest.fail("a table of edges"))
    monkeypatch.setattr(wl, "both_orders", lambda g: [pm.Case(m, 0.1, g.n // 2, target=20) for m in ("batched", "budgeted")])
    assert wl.series(wl.w3_rows(spark, sf_dir), "accepted") == [20, 20]
