"""The experiments, over the given tables: what each measure does as eps, k, the budget, the order and the schedule change."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession

from graphletlab.operators import buckets as bk
from graphletlab.operators import exact as ex
from graphletlab.operators import orders as od
from graphletlab.operators import sampling as sm
from graphletlab.operators.bit_lists import BitRows, bit_rows
from graphletlab.operators.graph import Graph
from graphletlab.operators.pass_model import Case, batches, exact_weight, run_cases
from graphletlab.plans import ledger as lg
from graphletlab.sources.table_graphs import dense_bits, table_graph

EPS = (0.1, 0.25, 0.5, 1.0, 2.0)
SPARSE, DENSE, LARGE = "copart_r", "dense08", ("copart", "order_part", "part_supp")
ROW = "workload string, graph string, method string, k int, eps double, budget bigint, logical_passes bigint, sampling_passes bigint, rounds bigint, shaves bigint, peak_words bigint, edge_list_words bigint, trials bigint, accepted bigint, success double, success_floor double, seconds double"


def measured(spark: SparkSession, sf_dir: str, workload: str, name: str, cases) -> list[tuple]:
    """Rows of ROW, a row a case; cases: a function from a graph to a list. Passes of preprocessing are those of the order and one for the weights; trials go in
    batches that a memory of n words takes, each 2k-1 passes."""
    g = bit_rows(dense_bits(spark, sf_dir)) if name == DENSE else table_graph(spark, sf_dir, name).written(name).with_degrees()
    todo, rows = cases(g), []
    for r in sorted(run_cases(g, todo).collect(), key=lambda r: r["case"]):  # a row a case
        c, led = todo[r["case"]], lg.Ledger()
        led.hold(g.n, edges=r["edges"])
        if c.target:
            led.hold(g.n, c.k, kept_neighbours=True)
            led.hold(0, c.k, trials=min(r["trials"], lg.plan_trials(g.n, c.k)))
        sampling = batches(r["trials"], g.n, c.k) * (2 * c.k - 1)
        share = r["accepted"] / r["trials"] if r["trials"] else None
        rows.append((workload, name, c.method, c.k, c.eps, c.budget, r["passes"] + (1 if c.target else 0), sampling, r["rounds"], r["calls"], led.peak_words, 2 * g.m, r["trials"], r["accepted"], share, lg.success_lower_bound(c.k, c.eps), r["seconds"]))
    return rows


def _table(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    return spark.createDataFrame(rows, ROW)


def both_orders(g: Graph | BitRows) -> list[Case]:
    """Both orders within n/2 edges, at every eps, with trials for 100 accepted."""
    return [Case(m, e, g.n // 2, target=100) for e in EPS for m in ("batched", "budgeted")]


def budgeted_by_eps(g: Graph) -> list[Case]:
    return [Case("budgeted", e, g.n // 2, target=100) for e in EPS]


def budgeted_by_k(g: Graph) -> list[Case]:
    return [Case("budgeted", 1.0, g.n // 2, k=k, target=100) for k in (3, 4, 5)]


def by_budget(g: Graph) -> list[Case]:
    return [replace(c, target=0, budget=int(g.n * share)) for share in (0.25, 0.5, 1.0, 2.0, 4.0) for c in both_orders(g)]


def w2_rows(spark, sf_dir):
    return measured(spark, sf_dir, "w2", SPARSE, both_orders)


def w3_rows(spark, sf_dir):
    return measured(spark, sf_dir, "w3", DENSE, both_orders)


def large_rows(spark, sf_dir, workload, cases):
    return [r for name in LARGE for r in measured(spark, sf_dir, workload, name, cases)]


def w2_passes_sparse(spark, sf_dir):
    """Passes and memory by eps, both orders, on the sparse graph."""
    return _table(spark, w2_rows(spark, sf_dir))


def w3_passes_dense(spark, sf_dir):
    """The same on the dense graph."""
    return _table(spark, w3_rows(spark, sf_dir))


def w4_memory(spark, sf_dir):
    """Peak words by eps, both orders, both graphs."""
    return _table(spark, w2_rows(spark, sf_dir) + w3_rows(spark, sf_dir)).selectExpr("'w4' as workload", "graph", "method", "eps", "peak_words", "edge_list_words")


def w5_passes_large(spark, sf_dir):
    """Passes by eps of the budgeted order on the larger graphs."""
    return _table(spark, large_rows(spark, sf_dir, "w5", budgeted_by_eps))


def w6_memory_large(spark, sf_dir):
    """Their peak words beside those of the edge list."""
    return _table(spark, large_rows(spark, sf_dir, "w6", budgeted_by_eps)).select("workload", "graph", "method", "eps", "budget", "peak_words", "edge_list_words")


def w7_trials_by_eps(spark, sf_dir):
    """Trials for 100 accepted samples, k = 4, by eps."""
    return _table(spark, large_rows(spark, sf_dir, "w7", budgeted_by_eps)).select("workload", "graph", "k", "eps", "trials", "accepted", "success", "success_floor")


def w8_trials_by_k(spark, sf_dir):
    """Trials for 100 accepted samples, eps = 1, k of 3, 4 and 5."""
    return _table(spark, large_rows(spark, sf_dir, "w8", budgeted_by_k)).select("workload", "graph", "k", "eps", "trials", "accepted", "success", "success_floor")


def w12_budgets(spark, sf_dir):
    """Both orders by their budget, from a quarter of n to 4 n, and by eps."""
    return _table(spark, measured(spark, sf_dir, "w12", SPARSE, by_budget))


def w11_schedules(spark, sf_dir):
    """Passes and time of the sampling schedules for one batch."""
    g = table_graph(spark, sf_dir, "cosupp_rf").written("cosupp_rf")
    pre, rows = bk.preprocess(g, 3, 0.5, "exact"), []
    for schedule in sm.SCHEDULES:
        led = lg.Ledger(schedule)
        led.accepted = sm.sample(pre, 300, 1, schedule, ledger=led).where("accepted").count()
        led.close()
        rows.append(("w11", "cosupp_rf", schedule, 3, 0.5, 300, led.accepted, led.logical_passes, led.full_scans, led.partial_scans, led.seconds))
    return spark.createDataFrame(rows, "workload string, graph string, schedule string, k int, eps double, trials bigint, accepted bigint, logical_passes bigint, full_scans bigint, partial_scans bigint, seconds double")


def w10_success(spark, sf_dir):
    """The exact share of accepted trials beside its floor, from closed-form counts."""
    rows = []
    for name in ("copart_r", "cosupp_rf", "dense08", "user_next"):
        g = table_graph(spark, sf_dir, name).written(name).with_degrees()
        rows.append(("w10", name, 4, 1.0, lg.exact_success(ex.n_graphlets(g, 4), exact_weight(g, 4), 4, 1.0), lg.success_lower_bound(4, 1.0)))
    return spark.createDataFrame(rows, "workload string, graph string, k int, eps double, success double, success_floor double")


def star_and_clique(leaves: int, clique: int) -> list[tuple[int, int]]:
    """A star of so many leaves (its centre is vertex 0) with one edge to a clique of so many vertices (from 1000 on)."""
    tied = [(1000 + a, 1000 + b) for a in range(clique) for b in range(a + 1, clique)]
    return [(0, 1 + i) for i in range(leaves)] + tied + [(0, 1000)]


def w13_cores(spark, sf_dir):
    """Where a star's centre and a clique come in the order by degrees and in the core order."""
    rows = []
    for leaves, clique in ((12, 6), (30, 8), (8, 12)):
        g = Graph(spark.createDataFrame(star_and_clique(leaves, clique), "src bigint, dst bigint")).written("star-clique")
        for method, order in (("degrees", od.exact_order(g)), ("cores", od.core_order(g))):
            rank = {r["v"]: r["rank"] for r in order.collect()}  # a fixture
            inside = [rank[1000 + i] for i in range(clique)]
            rows.append(("w13", method, leaves, clique, rank[0], min(inside), max(inside)))
    return spark.createDataFrame(rows, "workload string, method string, leaves int, clique int, centre_rank bigint, first_of_clique bigint, last_of_clique bigint")


# ---- what the measures must show ---------------------------------------------------------------------------------

COLUMN = {x.split()[0]: i for i, x in enumerate(ROW.split(", "))}


def series(rows: list[tuple], column: str, **where) -> list:
    """A column over rows that agree with where, in their order."""
    return [r[COLUMN[column]] for r in rows if all(r[COLUMN[k]] == v for k, v in where.items())]


def falls(x: list) -> bool:
    return all(b <= a for a, b in zip(x, x[1:])) and x[-1] < x[0]


def rises(x: list) -> bool:
    return all(b >= a for a, b in zip(x, x[1:])) and x[-1] > x[0]


def _claims(spark: SparkSession, rows: list[tuple[str, bool]]) -> DataFrame:
    return spark.createDataFrame(rows, "claim string, holds boolean")


def order_claims(rows: list[tuple], name: str) -> list[tuple[str, bool]]:
    order, other = (series(rows, "logical_passes", method=m) for m in ("budgeted", "batched"))
    return [
        (f"{name}: preprocessing passes of the batched order fall with eps", falls(other)),
        (f"{name}: preprocessing passes of the budgeted order never rise with eps", all(b <= a for a, b in zip(order, order[1:]))),
        (f"{name}: eps moves the budgeted order less than the batched one", max(order) / min(order) < max(other) / min(other)),
        (f"{name}: sampling passes rise with eps", all(rises(series(rows, "sampling_passes", method=m)) for m in ("budgeted", "batched"))),
    ]


def w2_claims(spark, sf_dir):
    rows = w2_rows(spark, sf_dir)
    order, other = (series(rows, "logical_passes", method=m) for m in ("budgeted", "batched"))
    return _claims(spark, [*order_claims(rows, "sparse"), ("sparse: the budgeted order makes fewer passes at every eps", all(a < b for a, b in zip(order, other)))])


def w3_claims(spark, sf_dir):
    return _claims(spark, order_claims(w3_rows(spark, sf_dir), "dense"))


def w4_claims(spark, sf_dir):
    rows = [*w2_rows(spark, sf_dir), *w3_rows(spark, sf_dir)]
    return _claims(spark, [(f"{n}, {m}: less memory than the edge list at every eps", all(a < b for a, b in zip(series(rows, "peak_words", graph=n, method=m), series(rows, "edge_list_words", graph=n, method=m)))) for n in (SPARSE, DENSE) for m in ("batched", "budgeted")])


def w5_claims(spark, sf_dir):
    rows = large_rows(spark, sf_dir, "w5", lambda g: [replace(c, target=0) for c in budgeted_by_eps(g)])
    return _claims(spark, [(f"{n}: preprocessing passes never rise with eps", all(b <= a for a, b in zip(x, x[1:]))) for n in LARGE for x in [series(rows, "logical_passes", graph=n)]])


def w6_claims(spark, sf_dir):
    rows = large_rows(spark, sf_dir, "w6", budgeted_by_eps)
    return _claims(spark, [(f"{n}: less memory than the edge list at every eps", all(a < b for a, b in zip(series(rows, "peak_words", graph=n), series(rows, "edge_list_words", graph=n)))) for n in LARGE])


def w7_claims(spark, sf_dir):
    rows = large_rows(spark, sf_dir, "w7", budgeted_by_eps)
    return _claims(spark, [(f"{n}: trials for 100 samples rise with eps", rises(series(rows, "trials", graph=n)) and set(series(rows, "accepted", graph=n)) == {100}) for n in LARGE])


def w8_claims(spark, sf_dir):
    rows = large_rows(spark, sf_dir, "w8", budgeted_by_k)
    return _claims(spark, [(f"{n}: trials for 100 samples rise with k", rises(series(rows, "trials", graph=n)) and set(series(rows, "accepted", graph=n)) == {100}) for n in LARGE])


def w10_claims(spark, sf_dir):
    rows = large_rows(spark, sf_dir, "w10", budgeted_by_eps)
    measured_share = [(f"{n}: the success share is over ten times its floor", all(a > 10 * b for a, b in zip(series(rows, "success", graph=n), series(rows, "success_floor", graph=n)))) for n in LARGE]
    exact = [(f"{r['graph']}: so is the exact share", r["success"] > 10 * r["success_floor"]) for r in w10_success(spark, sf_dir).collect()]
    return _claims(spark, measured_share + exact)


def w12_claims(spark, sf_dir):
    rows = measured(spark, sf_dir, "w12", SPARSE, by_budget)
    return _claims(spark, [(f"budgeted, eps {e}: a larger budget never means more passes", all(b <= a for a, b in zip(x, x[1:])) and x[-1] < x[0]) for e in EPS for x in [series(rows, "logical_passes", method="budgeted", eps=e)]])


def w13_claims(spark, sf_dir):
    rows = w13_cores(spark, sf_dir).collect()
    by = {(r["method"], r["leaves"]): r for r in rows}
    return _claims(spark, [(f"{a} leaves: the centre comes {'before' if a >= c else 'within or after'} the clique by degrees, and before it by cores", (by["degrees", a]["centre_rank"] < by["degrees", a]["first_of_clique"]) == (a >= c) and by["cores", a]["centre_rank"] < by["cores", a]["first_of_clique"]) for a, c in ((12, 6), (30, 8), (8, 12))])


WORKLOADS = {f.__name__: f for f in (w2_passes_sparse, w3_passes_dense, w4_memory, w5_passes_large, w6_memory_large, w7_trials_by_eps, w8_trials_by_k, w10_success, w11_schedules, w12_budgets, w13_cores)}
CLAIMS = {f.__name__: f for f in (w2_claims, w3_claims, w4_claims, w5_claims, w6_claims, w7_claims, w8_claims, w10_claims, w12_claims, w13_claims)}
