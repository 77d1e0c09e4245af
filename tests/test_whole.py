"""What earlier forms left out."""

import math

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from graphletlab.operators import exact as ex
from graphletlab.operators import pass_model as pm
from graphletlab.operators.pass_model import run_cases
from graphletlab.plans import workloads as wl
from graphletlab.sources.table_graphs import table_graph
from test_entry import plain

PASSAGE = "one widespread passage of some seven words"


@pytest.fixture
def family_dir(spark, tmp_path):
    """Ten documents and conversations that share only what all of them hold, and two others that share their own."""
    texts = [f"{PASSAGE} own{i}" for i in range(10)] + ["a b c d e f", "x a b c d e"]
    spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame(list(enumerate(texts)), "conv_id bigint, text string").write.parquet(f"{tmp_path}/conversations.parquet")
    return str(tmp_path)


@pytest.mark.parametrize("name", ["doc_shingle", "conv_role"])
def test_what_many_share_ties_them(spark, family_dir, name):
    e = table_graph(spark, family_dir, name).edges
    assert e.where("src >= dst").count() == 0 and e.distinct().count() == e.count()
    two = e.alias("a").join(e.alias("b"), "src").where("a.dst < b.dst").select(F.col("a.dst"), F.col("b.dst")).distinct()
    assert {tuple(r) for r in two.collect()} == {(a, b) for a in range(10) for b in range(a + 1, 10)} | {(10, 11)}


@pytest.mark.parametrize("where", ["family", "given"])
def test_shingle_members_equal_sql(spark, sf_dir, family_dir, where):
    path = family_dir if where == "family" else sf_dir
    con = duckdb.connect()
    con.execute(f"create view documents as select * from '{path}/documents.parquet{'/*.parquet' if where == 'family' else ''}'")
    got = plain(entry.queries()["shingle_members"](spark, path).toPandas())
    assert got == plain(con.sql(entry.oracle_sql()["shingle_members"]).df())
    if where == "family":
        assert {r[2] for r in got} == {'2', '10'}


def test_both_orders_keep_the_budget_at_every_eps(spark, sf_dir):
    g = table_graph(spark, sf_dir, "copart_r").written("g")
    cases = wl.by_budget(g)
    assert {(c.method, c.eps, c.budget) for c in cases} == {(m, e, int(g.n * s)) for m in ("batched", "budgeted") for e in wl.EPS for s in (0.25, 0.5, 1.0, 2.0, 4.0)}
    assert all(r["edges"] <= cases[r["case"]].budget for r in run_cases(g, cases).collect())


@pytest.mark.parametrize("eps", [0.25, 1.0])
def test_the_model_makes_the_orders_of_the_tables(spark, sf_dir, eps):
    """The same vertices in the same order as over tables, and the same passes."""
    g = table_graph(spark, sf_dir, "copart_r").written("g")
    rows = g.edges.toPandas()
    src, dst = rows.src.to_numpy(), rows.dst.to_numpy()
    run = pm.budgeted(src, dst, np.concatenate([src, dst]), eps, g.n)
    order, led = wl.od.budgeted_order(g, eps, g.n)
    tied = [r["v"] for r in order.orderBy("rank").collect()]
    deg_left = {v for v in run.order} == set(tied)
    assert deg_left and led.logical_passes == run.passes and led.rounds == run.rounds
    rank = spark.createDataFrame([(v, i) for i, v in enumerate(run.order)], "v bigint, rank bigint")
    assert wl.od.check_order(g, rank, eps).count() == 0
    other = pm.batched(src, dst, np.concatenate([src, dst]), eps, 1, g.n)
    rank = spark.createDataFrame([(v, i) for i, v in enumerate(other.order)], "v bigint, rank bigint")
    assert wl.od.check_order(g, rank, eps).count() == 0


def test_trials_of_the_model_accept_as_theory_says():
    edges = np.array([(a, b) for a in range(9) for b in range(a + 1, 9) if (a * b) % 4 != 3])
    src, dst = edges[:, 0], edges[:, 1]
    run = pm.budgeted(src, dst, edges.ravel(), 0.0, 1000)
    sets = {frozenset((a, b, c)) for a, b in edges.tolist() for c in range(9) if c not in (a, b) and any({x, c} in [{*e} for e in edges.tolist()] for x in (a, b))}
    trials, accepted, z = pm.trials_until(src, dst, run.order, 3, 0.5, 2000, 3, 10**6)
    want = len(sets) / (z * 2 * 1.5**2)
    assert accepted == 2000 and abs(accepted / trials - want) < 5 * (want / trials) ** 0.5


def test_counts_beyond_64_bits_stay_whole(spark):
    """Sums over vertices of degree three million: their products of three don't fit 64 bits."""
    d = 3_000_000
    rows = spark.createDataFrame([(1, d), (2, d - 1)], "v bigint, deg bigint")
    got = rows.agg(ex._total(ex._big("deg") * (ex._big("deg") - 1) * (ex._big("deg") - 2), 6, "claws")).first()["claws"]
    assert int(got) == math.comb(d, 3) + math.comb(d - 1, 3)


def test_batched_order_keeps_its_guarantee_within_a_budget(spark):
    clique = wl.Graph(spark.createDataFrame([(a, b) for a in range(7) for b in range(a + 1, 7)] + [(0, 10), (10, 11)], "src bigint, dst bigint")).written("clique")
    order, led = wl.od.batched_order(clique, 2.0, 1, clique.n // 2)
    assert order.count() == clique.n and wl.od.check_order(clique, order, 2.0).count() == 0 and led.peak_words < 3 * clique.n + 2 * clique.m


def test_runs_hold_a_graph_once_in_32_bits(spark, sf_dir):
    """A task streams edges into lists of 4 bytes an arc, and one task runs many cases; over the budget it is refused, not cut."""
    g = table_graph(spark, sf_dir, "copart_r").written("g")
    rows = g.edges.toPandas()
    lists = pm.lists_of(rows.src.to_numpy(), rows.dst.to_numpy())
    assert lists.to.nbytes == 8 * g.m and lists.inside(np.arange(lists.n)).to.tolist() == lists.to.tolist()
    cases = wl.both_orders(g)
    got = {r["case"]: (r["rounds"], r["passes"], r["trials"], r["accepted"]) for r in run_cases(g, cases).collect()}
    assert set(got) == set(range(len(cases)))
    for i, c in enumerate(cases[:4]):
        run = pm.budgeted_over(lists, c.eps, c.budget) if c.method == "budgeted" else pm.batched_over(lists, c.eps, c.seed, c.budget)
        assert got[i] == (run.rounds, run.passes, *pm.trials_over(lists, run.order, c.k, c.eps, c.target, c.seed, c.most_trials)[:2])
    with pytest.raises(pm.TooLarge):
        run_cases(g, cases, edge_budget=g.m - 1)


def test_a_scan_a_vertex_has_no_bound_on_vertices(spark):
    """A path of 2,500 vertices and a triangle: more than 2,000 scans, the order of the heap."""
    edges = [(i, i + 1) for i in range(2499)] + [(9000, 9001), (9000, 9002), (9001, 9002)]
    g = wl.Graph(spark.createDataFrame(edges, "src bigint, dst bigint")).written("path")
    order, led = wl.od.exact_order_passes(g)
    assert sorted(map(tuple, order.collect())) == sorted(map(tuple, wl.od.exact_order(g).collect())) and led.logical_passes > 1200


def test_uniformity_where_the_smallest_ids_share_nothing(spark, tmp_path):
    """Suppliers 0 to 11 are never together, so that what they have among them is empty; sets around 0 are tested all the same."""
    rows = [(k, v, "R", "F") for k, (a, b) in enumerate([(i, 20 + j) for i in range(12) for j in range(6)] + [(20 + i, 20 + j) for i in range(6) for j in range(i)]) for v in (a, b)]
    spark.createDataFrame(rows, "l_orderkey bigint, l_suppkey bigint, l_returnflag string, l_linestatus string").write.parquet(f"{tmp_path}/lineitem.parquet")
    row = entry.queries()["uniformity"](spark, str(tmp_path)).first()
    assert (row["uniform"], row["close"], row["count_in_interval"]) == (True, True, True)


@pytest.mark.parametrize("name", ["cost_formulas", "gnp_source", "one_call_degree", "predicted_cost", "space_floor", "tradeoff", "trial_costs"])
def test_measures_follow_the_given_tables(spark, sf_dir, tmp_path, name):
    """Equal to SQL on the tables, and another result on other tables."""
    sizes = []
    for path in (sf_dir, str(tmp_path)):
        if path == str(tmp_path):
            for t in ("lineitem", "supplier"):
                rows = spark.read.parquet(f"{sf_dir}/{t}.parquet")
                rows.where("l_orderkey % 2 = 0" if t == "lineitem" else "s_suppkey > 2").coalesce(1).write.parquet(f"{path}/{t}.parquet")
        con = duckdb.connect()
        for t in ("lineitem", "supplier"):
            con.execute(f"create view {t} as select * from '{path}/{t}.parquet{'/*.parquet' if path == str(tmp_path) else ''}'")
        sizes.append(plain(entry.queries()[name](spark, path).toPandas()))
        assert sizes[-1] == plain(con.sql(entry.oracle_sql()[name]).df())
    assert sizes[0] != sizes[1]


def test_gnp_source_of_blocks(spark):
    """Two graphs of 30 and one of 5: the pairs of the whole graph that lie inside a block."""
    from graphletlab.sources.edges import register_sources

    register_sources(spark)
    read = lambda **o: {tuple(r) for r in spark.read.format("gnp_hash").options(n=65, p=0.5, **o).load().collect()}
    assert read(block=30) == {(a, b) for a, b in read() if (a - 1) // 30 == (b - 1) // 30}


def test_small_slices_make_the_same_pieces(spark, sf_dir):
    """The pipeline's last stage encodes less text at a time than the query."""
    from graphletlab import _tokenizer_assets

    from graphletlab.llm import packing

    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").limit(60)
    made = [sorted(map(tuple, packing.tokenize_pieces(docs, _tokenizer_assets.path("byte_bpe_50k.json"), 0, 2048, **o).drop("shard").collect())) for o in ({}, {"slice_bytes": 5_000})]
    assert made[0] == made[1] and len(made[0]) >= 60
