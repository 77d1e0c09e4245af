"""The worked example, invariants of orders, weights and samples, and exact counts against brute force."""

from itertools import combinations

import pytest
from pyspark.sql import functions as F

from graphletlab.functions.growth import canonical_mask, growth_probability, type_name
from graphletlab.operators import buckets as bk
from graphletlab.operators import exact as ex
from graphletlab.operators import orders as od
from graphletlab.operators import sampling as sm
from graphletlab.operators.components import connected_components
from graphletlab.operators.graph import Graph, canonicalize, forward_degrees, ranked_arcs
from graphletlab.plans import ledger as lg
from graphletlab.sources.table_graphs import table_graph

TAIL = [(1, 2), (1, 3), (2, 3), (3, 4), (4, 5)]


def graph(spark, edges):
    return Graph(canonicalize(spark.createDataFrame(edges, "src bigint, dst bigint"))).written()


def star_and_clique(leaves, size):
    return [(0, i) for i in range(1, leaves + 1)] + [(100 + a, 100 + b) for a, b in combinations(range(size), 2)]


def test_canonical_edges(spark):
    dirty = [(2, 1), (1, 2), (3, 3), (1, 2), (5, 4)]
    assert sorted(map(tuple, graph(spark, dirty).edges.collect())) == [(1, 2), (4, 5)]


def test_exact_order_of_the_worked_example(spark):
    rows = [(r["v"], r["d"]) for r in od.exact_order(graph(spark, TAIL)).orderBy("rank").collect()]
    assert rows == [(3, 3), (1, 1), (4, 1), (2, 0), (5, 0)]


def test_one_scan_a_vertex_gives_the_same_order(spark):
    g = graph(spark, TAIL)
    order, ledger = od.exact_order_passes(g)
    assert [r["v"] for r in order.orderBy("rank").collect()] == [3, 1, 4, 2, 5] and ledger.logical_passes >= 4


def test_weights_of_the_worked_example(spark):
    pre = bk.preprocess(graph(spark, TAIL), 3, 0.0, "exact")
    assert pre.z == 9 and abs(pre.gamma - 1 / 18) < 1e-12
    assert {r["v"]: int(r["b"]) for r in pre.buckets.collect()} == {3: 9, 1: 0, 4: 0, 2: 0, 5: 0}


@pytest.mark.parametrize("schedule", ["one_pass", "indexed"])
def test_every_graphlet_comes_out_equally_often(spark, schedule):
    pre = bk.preprocess(graph(spark, TAIL), 3, 0.0, "exact")
    rows = sm.sample(pre, 3000, 5, schedule).groupBy("s").agg(F.sum(F.col("accepted").cast("int")).alias("n"), F.max("q").alias("q"), F.max("accept_prob").alias("p")).collect()
    assert {tuple(r["s"]): round(r["q"] * 9) for r in rows} == {(1, 2, 3): 4, (1, 3, 4): 2, (2, 3, 4): 2, (3, 4, 5): 1}
    assert all(r["p"] <= 1 + 1e-12 for r in rows)
    each = 3000 / 18
    assert sum((r["n"] - each) ** 2 / each for r in rows) < 16.3  # chi square, 3 degrees, 0.1 %


def test_schedules_replay(spark):
    pre = bk.preprocess(graph(spark, TAIL), 3, 0.0, "exact")
    a = sorted(map(tuple, sm.sample(pre, 200, 9, "two_pass").select("trial", F.array_join(F.col("s").cast("array<string>"), "-")).collect()))
    b = sorted(map(tuple, sm.sample(pre, 200, 9, "indexed").select("trial", F.array_join(F.col("s").cast("array<string>"), "-")).collect()))
    assert a == b and len(a) == 200


def test_no_graphlet_gives_no_rows(spark):
    pre = bk.preprocess(graph(spark, [(1, 2), (3, 4)]), 4, 0.5, "exact")
    assert pre.z == 0 and sm.sample(pre, 10, 1, "one_pass").count() == 0


@pytest.mark.parametrize("eps", [0.5, 2.0])
def test_orders_keep_their_guarantee(spark, sf_dir, eps):
    g = table_graph(spark, sf_dir, "copart_r").written()
    for order in (od.batched_order(g, eps, 3)[0], od.batched_order(g, eps, 3, edge_budget=g.m // 2)[0], od.budgeted_order(g, eps)[0]):
        order = order.cache()
        assert order.count() == g.n == order.select("v").distinct().count()
        assert od.check_order(g, order, eps).count() == 0


def test_batches_over_tables_equal_batches_in_a_task(spark):
    edges = [(a, b) for a, b in combinations(range(9), 2) if (a * b) % 5 != 1]
    g = graph(spark, edges)
    local = od.batched_order(g, 2.0, 3)[0].select("v", "round", "shave", "batch")
    spread = od.batched_order(g, 2.0, 3, edge_budget=1, finish_in_memory=False)[0].select("v", "round", "shave", "batch")
    assert sorted(map(tuple, local.collect())) == sorted(map(tuple, spread.collect()))


def test_one_batch_a_round_breaks_the_guarantee(spark):
    both_sides = [(a, b) for a in range(6) for b in range(6, 12)]
    leaves = [(6 + i, 20 + i) for i in range(6)]  # all that the second side keeps once the first one has gone before it
    star = [(50, 51 + i) for i in range(4)]
    g = graph(spark, both_sides + leaves + star)
    assert od.check_order(g, od.naive_batch_order(g, 0.5)[0], 0.5).count() > 0
    assert od.check_order(g, od.batched_order(g, 0.5, 1)[0], 0.5).count() == 0


def test_theta_anchors(spark, sf_dir):
    g = table_graph(spark, sf_dir, "copart_r").written()
    assert od.measured_theta(g, od.exact_order(g)) == 1.0
    static = od.static_degree_order(g).cache()
    assert abs(od.measured_theta(g, static) - 1 / 7) < 1e-9 and abs(od.measured_theta(g, static, 2) - 1 / 4) < 1e-9


def test_star_and_clique(spark):
    first = od.exact_order(graph(spark, star_and_clique(7, 4))).orderBy("rank").first()["v"]
    assert first == 0
    rank = {r["v"]: r["rank"] for r in od.exact_order(graph(spark, star_and_clique(4, 7))).collect()}
    assert rank[0] in (2, 3)  # after the clique vertices of larger degree, ties going to the smaller id
    core = {r["v"]: r["rank"] for r in od.core_order(graph(spark, star_and_clique(7, 4))).collect()}
    assert core[0] < min(core[v] for v in range(100, 104))


def test_core_numbers_agree(spark, sf_dir):
    for g in (table_graph(spark, sf_dir, "cosupp_rf").written(), graph(spark, TAIL)):
        assert sorted(map(tuple, od.core_numbers(g).select("v", "core").collect())) == sorted(map(tuple, od.core_order(g).select("v", "core").collect()))


def test_nonempty_variants_agree(spark, sf_dir):
    for g in (table_graph(spark, sf_dir, "geo_tree").written(), graph(spark, [(1, 2), (2, 3), (3, 4), (6, 7), (7, 8), (8, 6)])):
        order = od.static_degree_order(g).cache()
        arcs, forward = ranked_arcs(g, order).cache(), forward_degrees(g, order).cache()
        for k in (3, 4):
            ways = [bk.nonempty_bfs(arcs, order, k), bk.nonempty_one_pass(arcs, forward, k), bk.nonempty_union_find(g, order, k)]
            got = [sorted(r["v"] for r in w.collect()) for w in ways]
            assert got[0] == got[1] == got[2]


@pytest.mark.parametrize("k", [3, 4, 5])
def test_growth_probabilities_of_a_bucket_sum_to_one(k):
    edges = {(a, b) for a, b in combinations(range(7), 2) if (3 * a + b) % 4}
    near = {v: {a + b - v for a, b in edges if v in (a, b)} for v in range(7)}

    def connected(s):
        seen, todo = {s[0]}, [s[0]]
        while todo:
            for w in near[todo.pop()] & set(s) - seen:
                seen.add(w)
                todo.append(w)
        return len(seen) == len(s)

    total = 0.0
    for s in combinations(range(7), k):
        if 0 in s and connected(s):
            total += growth_probability(0, list(s), {z: len(near[z]) for z in s}, [(a, b) for a, b in combinations(s, 2) if (a, b) in edges])
    assert abs(total - 1) < 1e-9


def test_exact_counts_match_enumeration(spark, sf_dir):
    g = table_graph(spark, sf_dir, "cosupp_rf").written()
    for k in (3, 4):
        closed = {r["type"]: r["n_graphlets"] for r in ex.exact_counts(g, k).collect() if r["n_graphlets"]}
        listed = {r["type"]: r["count"] for r in ex.with_edges(ex.enumerate_graphlets(g, k), g).groupBy("type").count().collect()}
        assert closed == listed
    sparse = table_graph(spark, sf_dir, "copart_r").written()
    assert {r["type"]: r["n_graphlets"] for r in ex.exact_counts(sparse, 4).collect()} == {"claw": 47245, "path": 143494, "paw": 25888, "cycle": 2310, "diamond": 1477, "clique": 180}


def test_types():
    assert type_name(4, 0b111111) == "clique" and type_name(3, 0b011) == "wedge"
    connected5 = set()
    for mask in range(1 << 10):
        pairs = [p for i, p in enumerate(combinations(range(5), 2)) if mask >> i & 1]
        seen = {0}
        for _ in range(5):
            seen |= {b for a, b in pairs if a in seen} | {a for a, b in pairs if b in seen}
        if len(seen) == 5:
            connected5.add(canonical_mask(5, mask))
    assert len(connected5) == 21


def test_samplers_and_costs(spark):
    g = graph(spark, TAIL)
    assert sm.in_memory_sampler(g, 3, 20, 1).count() == 20
    kept = sm.set_rejection(g, 3, 2000, 1).where("connected").count()
    assert abs(kept / 2000 - 0.4) < 0.06  # 4 of 10 sets
    assert abs(lg.success_lower_bound(4, 1.0) - 9.65e-5) < 1e-7
    assert lg.peel_params(1.0)["groups"] == 12 and lg.peel_params(0.1)["groups"] == 47
    pre = bk.preprocess(g, 3, 0.0, "exact")
    got, ledger = sm.sample_until(pre, 30, 2, first_batch=60)
    assert got.count() == 30 and ledger.accepted == 30


def test_components_by_stars_and_in_a_task(spark):
    edges = [(i, i + 1) for i in range(12)] + [(40, 30), (35, 40), (7, 7), (60, 50)]
    want = {**{i: 0 for i in range(13)}, 30: 30, 35: 30, 40: 30, 50: 50, 60: 50}
    table = spark.createDataFrame(edges, "a bigint, b bigint")
    for most in (0, 100):
        assert {r["v"]: r["component"] for r in connected_components(table, task_edges=most).collect()} == want
    assert connected_components(table.where("a = b")).count() == 0


def test_empty_graph(spark):
    g = graph(spark, [])
    assert g.n == 0 and od.exact_order(g).count() == 0
    assert ex.exact_counts(g, 3).agg(F.sum("n_graphlets")).first()[0] == 0
