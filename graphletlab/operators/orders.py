"""Vertex orders in which each vertex nearly dominates the degrees of those after it, and contrasts to them.

An order is a table (v, rank, …). theta: the least ratio of a vertex's degree among those after it to any later
vertex's; the batched and the budgeted order guarantee 1 / (1 + eps). The budgeted one's steps are our own construction.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from graphletlab.functions.draws import h48
from graphletlab.operators import local_peel
from graphletlab.operators.graph import Graph, forward_degrees, global_rank, induced, max_degree, remove, to_arcs
from graphletlab.plans.ledger import Ledger, peel_params
from graphletlab.session import ship_package, write_scratch

#: Edges, and vertices, that one task may hold.
TASK_EDGES, TASK_VERTICES = 20_000_000, 20_000_000
LOG = "v bigint, round int, shave int, batch int, delta bigint, place bigint"


class TooLarge(ValueError):
    """A step that one task would have to hold exceeds its budget."""


def _in_one_task(edges: DataFrame, extra: DataFrame | None, work, schema: str) -> DataFrame:
    """Runs work over edges (and rows v, x) gathered into one task; callers check the size first."""
    ship_package(edges.sparkSession)
    rows = edges.select(F.col("src").alias("a"), F.col("dst").alias("b"), F.lit(True).alias("edge"))
    if extra is not None:
        rows = rows.unionByName(extra.select(F.col("v").alias("a"), F.col("x").cast("bigint").alias("b"), F.lit(False).alias("edge")))

    def run(table: pa.Table) -> pa.Table:
        a, b, edge = (table.column(c).to_numpy() for c in ("a", "b", "edge"))
        edge = edge.astype(bool)
        return work(a[edge], b[edge], a[~edge], b[~edge])

    return rows.withColumn("task", F.lit(0)).groupBy("task").applyInArrow(run, schema)


def _log(rows: list[tuple]) -> pa.Table:
    columns = list(zip(*rows)) if rows else [[]] * 6
    kinds = (pa.int64(), pa.int32(), pa.int32(), pa.int32(), pa.int64(), pa.int64())
    return pa.Table.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds)], names=[x.split()[0] for x in LOG.split(", ")])


def _ranked(log: DataFrame) -> DataFrame:
    return global_rank(log, ["round", "shave", "batch", "place", "v"]).select("v", "rank", "round", "shave", "batch", "delta")


def exact_order(g: Graph, edge_budget: int = TASK_EDGES) -> DataFrame:
    """Repeatedly a vertex of largest current degree, ties to the smaller id, in one task; v, rank, d."""
    if g.m > edge_budget:
        raise TooLarge(f"{g.m} edges exceed the budget of {edge_budget}")

    def work(src, dst, alone, _):
        taken = local_peel.exact(local_peel.Adjacency(src, dst, alone))
        return pa.table({"v": pa.array([v for v, _ in taken], pa.int64()), "rank": pa.array(range(len(taken)), pa.int64()), "d": pa.array([d for _, d in taken], pa.int64())})

    extra = None if g.isolated is None else g.isolated.select("v", F.lit(0).alias("x"))
    return _in_one_task(g.edges, extra, work, "v bigint, rank bigint, d bigint")


def exact_order_passes(g: Graph, most: int | None = None, edge_budget: int = TASK_EDGES) -> tuple[DataFrame, Ledger]:
    """The same order with one scan a vertex: the baseline whose passes grow with n. One task makes the scans, over what is left of the edges in
    the order they came, and keeps degrees alone between them. Refuses more than `most` vertices, if given, and more edges than a task holds."""
    if most is not None and g.n > most:
        raise TooLarge(f"{g.n} scans")
    if g.m > edge_budget:
        raise TooLarge(f"{g.m} edges exceed the budget of {edge_budget}")

    def work(src, dst, alone, _):
        ids = np.unique(np.concatenate([src, dst, alone]))
        a, b = (np.searchsorted(ids, x).astype(np.int32) for x in (src, dst))
        deg = np.bincount(a, minlength=len(ids)) + np.bincount(b, minlength=len(ids))
        taken, scans = [], 0
        while len(ids) and (i := int(deg.argmax())) >= 0 and deg[i] > 0:  # the first of the largest, so the smallest id
            taken.append((i, int(deg[i])))
            x, y = a == i, b == i
            np.subtract.at(deg, b[x], 1)
            np.subtract.at(deg, a[y], 1)
            deg[i] = -1
            stay = ~(x | y)
            a, b, scans = a[stay], b[stay], scans + 1
        taken += [(i, 0) for i in np.flatnonzero(deg == 0).tolist()]
        rows = [(int(ids[i]), rank, d) for rank, (i, d) in enumerate(taken)] + [(-1, -1, scans + (scans < len(ids)))]  # the last scan finds no edge
        return pa.table({k: pa.array([r[j] for r in rows], pa.int64()) for j, k in enumerate(("v", "rank", "d"))})

    extra = None if g.isolated is None else g.isolated.select("v", F.lit(0).alias("x"))
    ledger = Ledger("exact order, a scan a vertex")
    order = write_scratch(_in_one_task(g.edges, extra, work, "v bigint, rank bigint, d bigint"), "order")
    note = order.where("rank = -1").first()
    ledger.logical_passes = ledger.full_scans = note["d"] if note else 0
    ledger.hold(g.n)
    return order.where("rank >= 0"), ledger.close()


def random_groups(level: DataFrame, groups: int, seed: int, rnd: int, call: int) -> DataFrame:
    """Deals the vertices of a level into groups, each by its own draw."""
    return level.withColumn("batch", (h48(seed, "group", rnd, call, F.col("v")) % groups).cast("int"))


def low_conflict(level_edges: DataFrame, dealt: DataFrame, most: float) -> DataFrame:
    """Of the dealt vertices, those with at most `most` neighbours in their own group."""
    b = dealt.select("v", "batch")
    same = level_edges.join(b.select(F.col("v").alias("src"), F.col("batch").alias("x")), "src").join(b.select(F.col("v").alias("dst"), F.col("batch").alias("y")), "dst").where("x = y")
    conflicts = to_arcs(same.select("src", "dst")).groupBy(F.col("src").alias("v")).agg(F.count("*").alias("conflicts"))
    return dealt.join(conflicts, "v", "left").where(F.coalesce("conflicts", F.lit(0)) <= most).drop("conflicts")


def _shave_distributed(level: DataFrame, level_edges: DataFrame, delta: int, seed: int, rnd: int, q: dict, ledger: Ledger, early_drop: bool = False) -> DataFrame:
    """Empties a level (v, deg) batch by batch over its own edges, which alone change the degrees of its vertices.

    early_drop: a call first drops the vertices that earlier batches have brought below the level; they come back in a later round.
    """
    need, most, logs, call = delta / (1 + q["alpha"]) - 1e-9, delta / (1 + q["beta"]) + 1e-9, [], 0
    while level.limit(1).count():
        own = induced(level_edges, level)
        quiet = write_scratch(low_conflict(own, random_groups(level, q["groups"], seed, rnd, call), most), "quiet")
        state = level
        for i in range(q["groups"]):
            taken = write_scratch(quiet.where(F.col("batch") == i).select("v").join(state, "v").where(F.col("deg") >= need), "batch")
            logs.append(taken.select("v", F.lit(rnd).alias("round"), F.lit(call).alias("shave"), F.lit(i).alias("batch"), F.lit(delta).cast("bigint").alias("delta"), F.lit(0).cast("bigint").alias("place")))
            lost = to_arcs(own).join(taken.select(F.col("v").alias("dst")), "dst", "left_semi").groupBy(F.col("src").alias("v")).agg(F.count("*").alias("lost"))
            state = state.join(taken.select("v"), "v", "left_anti").join(lost, "v", "left").select("v", (F.col("deg") - F.coalesce("lost", F.lit(0))).alias("deg"))
            state = write_scratch(state, "level")
        left = state.join(quiet.select("v"), "v", "left_anti")
        level = write_scratch(left.where(F.col("deg") >= need) if early_drop else left, "level")
        ledger.logical_passes += 1 + q["groups"]
        ledger.partial_scans += 1 + q["groups"]
        ledger.shaves += 1
        call += 1
    out = logs[0]
    for x in logs[1:]:
        out = out.unionByName(x)
    return write_scratch(out, "order-log")


def _level_round(g: Graph, alive: DataFrame, deg: DataFrame, delta: int, seed: int, rnd: int, q: dict, edge_budget: int, ledger: Ledger, early_drop: bool = False) -> DataFrame:
    """One round of the batched order: the log of what is taken from the level of largest degrees (deg: v, deg, from a table)."""
    level = write_scratch(deg.where(F.col("deg") >= delta / (1 + q["alpha"]) - 1e-9), "level")
    level_edges = write_scratch(induced(alive, level), "level-edges")
    ledger.full_scans += 1
    m_level, n_level = level_edges.count(), level.count()
    ledger.hold(g.n, edges=min(m_level, edge_budget))
    if m_level > edge_budget or n_level > TASK_VERTICES:
        return _shave_distributed(level, level_edges, delta, seed, rnd, q, ledger, early_drop)

    def work(src, dst, v, x):
        adj = local_peel.Adjacency(src, dst, v)
        d = np.zeros(adj.n, np.int64)
        d[np.searchsorted(adj.ids, v)] = x
        taken, calls = local_peel.shave_level(adj, d, np.arange(adj.n), delta, seed, rnd, q, early_drop)
        return _log([(int(adj.ids[i]), rnd, c, b, delta, 0) for i, c, b, _ in taken] + [(-1, rnd, calls, 0, 0, 0)])

    own = write_scratch(_in_one_task(level_edges, level.select("v", F.col("deg").alias("x")), work, LOG), "order-log")
    calls = own.where("v = -1").first()["shave"]
    ledger.shaves += calls
    ledger.logical_passes += calls * (1 + q["groups"])
    ledger.partial_scans += 1
    return own.where("v >= 0")


def _without_edges(deg: DataFrame, rnd: int) -> DataFrame:
    """The log of vertices that no edge is left at: any order of them serves, so no task gathers them."""
    return deg.where("deg = 0").select("v", F.lit(rnd).alias("round"), F.lit(0).alias("shave"), F.lit(0).alias("batch"), F.lit(0).cast("bigint").alias("delta"), F.lit(0).cast("bigint").alias("place"))


def batched_order(g: Graph, eps: float, seed: int = 1, edge_budget: int = TASK_EDGES, finish_in_memory: bool = True, early_drop: bool = False) -> tuple[DataFrame, Ledger]:
    """Rounds that take all vertices near the largest degree, in random batches with few edges inside.

    A level's own edges go to one task if they fit the budget, else batches are steps over tables. finish_in_memory: once all
    that is left fits, one task runs the remaining rounds, by the same rules and draws; passes are counted alike.
    """
    q, ledger = peel_params(eps), Ledger("batched order")
    logs, alive, rnd = [], g.edges, 0
    rest = g.vertices.select("v")
    while True:
        arcs = to_arcs(alive)
        deg = write_scratch(rest.join(arcs.groupBy(F.col("src").alias("v")).agg(F.count("*").alias("deg")), "v", "left").select("v", F.coalesce("deg", F.lit(0)).alias("deg")), "degrees")
        top = deg.agg(F.max("deg").alias("delta"), F.sum("deg").alias("arcs"), F.count("*").alias("n"), F.count_if(F.col("deg") > 0).alias("tied")).first()
        if not top["n"]:
            break
        m_left = top["arcs"] // 2
        ledger.full_scans += 1
        if not top["tied"]:
            ledger.logical_passes += 1
            ledger.rounds += 1
            logs.append(_without_edges(deg, rnd))
            break
        if m_left <= edge_budget and top["n"] <= TASK_VERTICES and finish_in_memory:

            def work(src, dst, alone, _, first=rnd):
                rows, rounds, calls, passes = local_peel.batched(local_peel.Adjacency(src, dst, alone), seed, q, first)
                return _log([(*r, 0) for r in rows] + [(-1, rounds, calls, 0, passes, 0)])

            tail = write_scratch(_in_one_task(alive, deg.select("v", F.col("deg").alias("x")), work, LOG), "order-log")
            note = tail.where("v = -1").first()
            ledger.rounds, ledger.shaves, ledger.logical_passes = ledger.rounds + note["round"], ledger.shaves + note["shave"], ledger.logical_passes + note["delta"]
            ledger.full_scans += 1
            ledger.hold(g.n, edges=min(m_left, edge_budget))
            logs.append(tail.where("v >= 0"))
            break
        ledger.logical_passes += 1
        own = _level_round(g, alive, deg, top["delta"], seed, rnd, q, edge_budget, ledger, early_drop)
        logs.append(own)
        rest = write_scratch(deg.select("v").join(own.select("v"), "v", "left_anti"), "rest")
        alive = write_scratch(remove(alive, own.select("v")), "alive")
        ledger.rounds += 1
        rnd += 1
    log = logs[0]
    for x in logs[1:]:
        log = log.unionByName(x)
    return _ranked(log), ledger.close()


def budgeted_order(g: Graph, eps: float, edge_budget: int | None = None, hybrid: float = 0.0, seed: int = 1) -> tuple[DataFrame, Ledger]:
    """Rounds that load as many vertices of largest degree as have edges among them within the budget (n/2 if None), and
    take from these exactly while their degree stays within 1 + eps of the largest one outside.

    Three scans a round: degrees, how many edges each prefix of the sorted vertices has inside, the edges of the chosen prefix.
    A task holds no more than TASK_EDGES edges and TASK_VERTICES vertices, whatever the budget; vertices without an edge left go without a task.
    hybrid: a round that takes less than this share of the level of largest degrees takes the level by batches instead, as the batched order does.
    """
    budget, ledger = min(edge_budget if edge_budget is not None else max(1, g.n // 2), TASK_EDGES), Ledger("budgeted order")
    logs, alive, rnd, rest = [], g.edges, 0, g.vertices.select("v")
    while True:
        deg = write_scratch(rest.join(to_arcs(alive).groupBy(F.col("src").alias("v")).agg(F.count("*").alias("deg")), "v", "left").select("v", F.coalesce("deg", F.lit(0)).alias("deg")), "degrees")
        top = deg.agg(F.max("deg").alias("delta"), F.sum("deg").alias("arcs"), F.count("*").alias("n"), F.count_if(F.col("deg") > 0).alias("tied")).first()
        if not top["n"]:
            break
        ledger.logical_passes += 1
        ledger.full_scans += 1
        m_left = top["arcs"] // 2
        if not top["tied"]:
            logs.append(_without_edges(deg, rnd))
            ledger.rounds += 1
            break
        if m_left <= budget and top["tied"] <= TASK_VERTICES:
            chosen, outside, loaded = deg.where("deg > 0"), 0, alive
            ledger.logical_passes += 1
            ledger.full_scans += 1
        else:
            placed = write_scratch(global_rank(deg, [F.desc("deg"), F.col("v")], "at"), "placed")
            p = placed.select("v", "at")
            later = alive.join(p.select(F.col("v").alias("src"), F.col("at").alias("x")), "src").join(p.select(F.col("v").alias("dst"), F.col("at").alias("y")), "dst").groupBy(F.greatest("x", "y").alias("at")).agg(F.count("*").alias("closed"))
            cut = min(_largest_prefix(write_scratch(later, "closed"), budget), TASK_VERTICES)
            chosen = write_scratch(placed.where(F.col("at") < cut).select("v", "deg"), "chosen")
            outside = placed.where(F.col("at") >= cut).agg(F.max("deg")).first()[0] or 0
            loaded = write_scratch(induced(alive, chosen), "loaded")
            ledger.logical_passes += 2
            ledger.full_scans += 2
        ledger.hold(g.n, edges=min(m_left, budget))
        floor = outside / (1 + eps) - 1e-9 if outside else 0.0

        def work(src, dst, v, x, floor=floor, rnd=rnd, outside=outside):
            adj = local_peel.Adjacency(src, dst, v)
            full = np.zeros(adj.n, np.int64)
            full[np.searchsorted(adj.ids, v)] = x
            taken = local_peel.exact(adj, full - adj.degrees(), floor)
            return _log([(v, rnd, 0, 0, max(d, outside), i) for i, (v, d) in enumerate(taken)])

        own = write_scratch(_in_one_task(loaded, chosen.select("v", F.col("deg").alias("x")), work, LOG), "order-log")
        q = peel_params(eps)
        if hybrid and m_left > budget and own.count() < hybrid * deg.where(F.col("deg") >= top["delta"] / (1 + q["alpha"]) - 1e-9).count():
            own = _level_round(g, alive, deg, top["delta"], seed, rnd, q, budget, ledger)
        logs.append(own)
        if not outside and m_left <= budget and top["tied"] <= TASK_VERTICES:  # the last round
            logs.append(_without_edges(deg, rnd))
            ledger.rounds += 1
            break
        rest = write_scratch(deg.select("v").join(own.select("v"), "v", "left_anti"), "rest")
        alive = write_scratch(remove(alive, own.select("v")), "alive")
        ledger.rounds += 1
        rnd += 1
    log = logs[0]
    for x in logs[1:]:
        log = log.unionByName(x)
    return _ranked(log), ledger.close()


def _largest_prefix(closed: DataFrame, budget: int) -> int:
    """How many leading vertices have at most budget edges among them; closed (at, closed): edges that end at a place.

    Blocks of places halve the search: sums of a thousand blocks, then of the places of one.
    """
    last = closed.agg(F.max("at")).first()[0]
    size = last // 1000 + 1
    total = 0
    for r in closed.groupBy((F.col("at") / size).cast("bigint").alias("block")).agg(F.sum("closed").alias("n")).orderBy("block").collect():  # a thousand rows
        if total + r["n"] > budget:
            inside = Window.orderBy("at").rowsBetween(Window.unboundedPreceding, Window.currentRow)
            block = closed.where((F.col("at") / size).cast("bigint") == r["block"])
            over = block.withColumn("sum", F.sum("closed").over(inside)).where(F.col("sum") + total > budget).agg(F.min("at")).first()[0]
            return int(over)
        total += r["n"]
    return int(last) + 1


def naive_batch_order(g: Graph, eps: float) -> tuple[DataFrame, Ledger]:
    """All vertices near the largest degree in one batch a round: fewer passes, but no guarantee."""
    q, ledger, logs, alive, rnd = peel_params(eps), Ledger("one batch a round"), [], g.edges, 0
    rest = g.vertices.select("v")
    while True:
        deg = write_scratch(rest.join(to_arcs(alive).groupBy(F.col("src").alias("v")).agg(F.count("*").alias("deg")), "v", "left").select("v", F.coalesce("deg", F.lit(0)).alias("deg")), "degrees")
        delta = deg.agg(F.max("deg")).first()[0]
        if delta is None:
            break
        own = deg.where(F.col("deg") >= delta / (1 + q["alpha"]) - 1e-9).select("v", F.lit(rnd).alias("round"), F.lit(0).alias("shave"), F.lit(0).alias("batch"), F.lit(delta).cast("bigint").alias("delta"), F.lit(0).cast("bigint").alias("place"))
        logs.append(own)
        rest = write_scratch(deg.select("v").join(own.select("v"), "v", "left_anti"), "rest")
        alive = write_scratch(remove(alive, own.select("v")), "alive")
        ledger.logical_passes += 1
        ledger.full_scans += 1
        ledger.rounds += 1
        rnd += 1
    log = logs[0]
    for x in logs[1:]:
        log = log.unionByName(x)
    return _ranked(log), ledger.close()


def core_order(g: Graph, edge_budget: int = TASK_EDGES) -> DataFrame:
    """v, rank, core: by repeated removal of a vertex of least degree, in one task. A contrast, not a substitute."""
    if g.m > edge_budget:
        raise TooLarge(f"{g.m} edges exceed the budget of {edge_budget}")

    def work(src, dst, alone, _):
        out = local_peel.core(local_peel.Adjacency(src, dst, alone))
        return pa.table({"v": pa.array([v for v, _ in out], pa.int64()), "rank": pa.array(range(len(out)), pa.int64()), "core": pa.array([c for _, c in out], pa.int64())})

    return _in_one_task(g.edges, None if g.isolated is None else g.isolated.select("v", F.lit(0).alias("x")), work, "v bigint, rank bigint, core bigint")


def core_numbers(g: Graph, most_rounds: int = 10_000) -> DataFrame:
    """v, core over tables: each round removes what has no more than the level's degree; the level rises to the least degree left."""
    alive, rest, found, level = g.edges, g.vertices.select("v"), None, 0
    for _ in range(most_rounds):
        deg = rest.join(to_arcs(alive).groupBy(F.col("src").alias("v")).agg(F.count("*").alias("deg")), "v", "left").select("v", F.coalesce("deg", F.lit(0)).alias("deg"))
        deg = write_scratch(deg, "degrees")
        least = deg.agg(F.min("deg")).first()[0]
        if least is None:
            break
        level = max(level, least)
        gone = deg.where(F.col("deg") <= level).select("v", F.lit(level).cast("bigint").alias("core"))
        found = gone if found is None else found.unionByName(gone)
        rest, alive = deg.where(F.col("deg") > level).select("v"), write_scratch(remove(alive, gone), "alive")
    return found if found is not None else g.vertices.select("v", F.lit(0).cast("bigint").alias("core"))


def static_degree_order(g: Graph) -> DataFrame:
    """By degree in the whole graph, largest first, ties to the smaller id; without any guarantee. v, rank."""
    return global_rank(g.vertices, [F.desc("deg"), F.col("v")]).select("v", "rank")


def dominance(g: Graph, order: DataFrame) -> DataFrame:
    """v, rank, d, later_max: each vertex's degree among those after it, and the largest such degree of itself and those.

    The degree of u among what follows a place only falls as the place moves on, and changes at ranks of u's neighbours: so the pairs
    (rank of an earlier neighbour, how many of u's neighbours are at or after it), with (own rank, own degree), hold every value, and
    the running maximum from the last rank back is the answer. The running maximum is taken by blocks of ranks, then inside each.
    """
    r = order.select("v", "rank")
    e = g.edges.join(r.select(F.col("v").alias("src"), F.col("rank").alias("a")), "src").join(r.select(F.col("v").alias("dst"), F.col("rank").alias("b")), "dst")
    arcs = e.select(F.explode(F.array(F.struct(F.col("src").alias("u"), F.col("a").alias("ur"), F.col("b").alias("wr")), F.struct(F.col("dst").alias("u"), F.col("b").alias("ur"), F.col("a").alias("wr")))).alias("x")).select("x.*")
    near = arcs.withColumn("n", F.row_number().over(Window.partitionBy("u").orderBy(F.desc("wr"))))
    d = forward_degrees(g, order)
    points = near.where("wr < ur").select(F.col("wr").alias("rank"), F.col("n").cast("bigint").alias("x")).unionByName(d.select("rank", F.col("d").alias("x"))).groupBy("rank").agg(F.max("x").alias("x"))
    points = points.withColumn("block", (F.col("rank") / F.lit(10_000)).cast("bigint"))
    ahead = points.groupBy("block").agg(F.max("x").alias("block_max")).withColumn("later_block", F.max("block_max").over(Window.orderBy(F.desc("block")).rowsBetween(Window.unboundedPreceding, -1)))
    inside = Window.partitionBy("block").orderBy(F.desc("rank")).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    later = points.join(F.broadcast(ahead.select("block", "later_block")), "block").withColumn("later_max", F.greatest(F.max("x").over(inside), F.coalesce("later_block", F.lit(0))))
    return d.join(later.select("rank", "later_max"), "rank").select("v", "rank", "d", "later_max")


def measured_theta(g: Graph, order: DataFrame, least_degree: int = 1) -> float:
    """The order's realised theta over vertices whose degree among those after is at least least_degree (2: the printed reading)."""
    low = dominance(g, order).where(F.col("d") >= least_degree).agg(F.min(F.col("d") / F.col("later_max"))).first()[0]
    return 1.0 if low is None else float(low)


def check_order(g: Graph, order: DataFrame, eps: float) -> DataFrame:
    """Rows (v, rank, d, later_max) that break the guarantee at eps."""
    return breaks(dominance(g, order), eps)


def breaks(d: DataFrame, eps: float) -> DataFrame:
    """Of dominance()'s rows, those that break the guarantee at eps."""
    return d.where((F.col("d") >= 1) & (F.col("d") * (1 + eps) < F.col("later_max") - 1e-9))


__all__ = ["TooLarge", "batched_order", "breaks", "budgeted_order", "check_order", "core_numbers", "core_order", "dominance", "exact_order", "exact_order_passes", "low_conflict", "max_degree", "measured_theta", "naive_batch_order", "random_groups", "static_degree_order"]
