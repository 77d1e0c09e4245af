"""Uniform samples of connected induced k-vertex subgraphs: trials that share scans of the graph, and baselines.

A trial draws a start by weight, grows a set edge by edge, and is accepted so that every graphlet comes out with one and
the same probability. All draws depend on seed, trial and step alone, so trials are independent though they share every
scan, and neither partitions nor reruns change a result. A rejected trial is a row with accepted = false.
"""

from __future__ import annotations

import random

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from graphletlab.functions.draws import below, h48, unit
from graphletlab.functions.growth import growth_probability, growth_probability_udf
from graphletlab.operators import local_peel
from graphletlab.operators.buckets import Prepared
from graphletlab.operators.graph import Graph, count_at_least, fetch_position, numbered_arcs
from graphletlab.operators.orders import TASK_EDGES, TooLarge, _in_one_task
from graphletlab.plans.ledger import Ledger, acceptance_constant, exact_success
from graphletlab.session import ship_package, write_scratch

SCHEDULES = ("one_pass", "two_pass", "indexed", "naive")
#: Blocks of buckets between which a start is looked up first.
BLOCKS = 1024


def passes_of(schedule: str, k: int) -> int:
    """Passes of a batch of trials."""
    return k if schedule in ("one_pass", "naive") else 2 * k - 1


def draw_starts(pre: Prepared, trials: int, seed: int, first_trial: int = 0) -> DataFrame:
    """trial, v, vrank, d: starts by weight. A draw finds its bucket among those that share its part of the total weight."""
    spark = pre.arcs.sparkSession
    full = pre.buckets.where("b > 0")
    top = full.agg(F.max("rank")).first()[0]
    draws = spark.range(first_trial, first_trial + trials).withColumnRenamed("id", "trial")
    if top is None:
        return draws.where("false").select("trial", F.lit(0).cast("bigint").alias("v"), F.lit(0).cast("bigint").alias("vrank"), F.lit(0).cast("bigint").alias("d"))
    # sums before each bucket, by blocks of ranks and then inside each
    size = top // BLOCKS + 1
    blocked = full.withColumn("block", (F.col("rank") / F.lit(size)).cast("bigint"))
    sums = blocked.groupBy("block").agg(F.sum("b").cast("decimal(38,0)").alias("b"))
    base = sums.select("block", F.coalesce(F.sum("b").over(Window.orderBy("block").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).cast("decimal(38,0)").alias("low"))  # BLOCKS rows
    inside = Window.partitionBy("block").orderBy("rank").rowsBetween(Window.unboundedPreceding, -1)
    x = (F.col("low") + F.coalesce(F.sum("b").over(inside), F.lit(0))).cast("decimal(38,0)")
    places = blocked.join(F.broadcast(base), "block").select("v", "rank", "d", "b", x.alias("x"))
    # draws meet buckets in shares of the total weight, which get as many draws each; a bucket stands in every share that it reaches into
    width = -(-pre.z // BLOCKS)
    share = lambda c: F.expr(f"cast({c} div cast('{width}' as decimal(38,0)) as bigint)")
    spans = places.withColumn("share", F.explode(F.sequence(share("x"), share("(x + b - 1)"))))
    marks = spans.select("share", "x", F.lit(0).alias("kind"), F.struct("v", "rank", "d").alias("bucket"), F.lit(None).cast("bigint").alias("trial"))
    drawn = draws.withColumn("x", below(F.lit(str(pre.z)).cast("decimal(38,0)"), seed, "start", F.col("trial")).cast("decimal(38,0)"))
    asks = drawn.select(share("x").alias("share"), "x", F.lit(1).alias("kind"), F.lit(None).cast("struct<v:bigint,rank:bigint,d:bigint>").alias("bucket"), "trial")
    found = marks.unionByName(asks).withColumn("hit", F.last("bucket", ignorenulls=True).over(Window.partitionBy("share").orderBy("x", "kind").rowsBetween(Window.unboundedPreceding, Window.currentRow))).where("kind = 1")
    return found.select("trial", F.col("hit.v").alias("v"), F.col("hit.rank").alias("vrank"), F.col("hit.d").alias("d"))


def _grow_one_pass(starts: DataFrame, arcs: DataFrame, k: int, seed: int, naive: bool, ledger: Ledger) -> DataFrame:
    """Each step scans the arcs once and keeps the cut edge with the least draw, which makes it uniform over the cut."""
    state = starts.withColumn("s", F.array("v"))
    for step in range(1, k):
        if naive:  # each arc meets each trial
            cut = arcs.join(F.broadcast(state), F.array_contains("s", F.col("src")) & (F.col("dst_rank") >= F.col("vrank")) & ~F.array_contains("s", F.col("dst")))
        else:
            cut = state.withColumn("src", F.explode("s")).join(arcs, "src").where((F.col("dst_rank") >= F.col("vrank")) & ~F.array_contains("s", F.col("dst")))
        pick = cut.groupBy("trial").agg(F.min_by("dst", F.struct(h48(seed, "edge", step, F.col("trial"), F.col("src"), F.col("dst")).alias("draw"), F.col("src"), F.col("dst"))).alias("new"))
        state = write_scratch(state.join(pick, "trial").withColumn("s", F.concat("s", F.array("new"))).drop("new"), "trials")
        ledger.logical_passes += 1
        ledger.full_scans += 1
    return state


def _grow_two_pass(starts: DataFrame, arcs: DataFrame, k: int, seed: int, indexed: bool, ledger: Ledger) -> DataFrame:
    """Each step scans twice: counts of the newest member's later neighbours, all thresholds at once, and its arcs into the set;
    then the neighbour at the drawn place of the drawn member. Members' own places in a list are stepped over.

    indexed: lists are numbered once, so that both scans are lookups.
    """
    numbered = write_scratch(numbered_arcs(arcs), "numbered-arcs") if indexed else None
    none, no_edges = F.array().cast("array<struct<z:bigint,pos:bigint>>"), F.array().cast("array<struct<a:bigint,b:bigint>>")
    asked = lambda rows: numbered if indexed else numbered_arcs(arcs.join(rows.distinct(), "src", "left_semi"))
    state = starts.withColumn("s", F.array("v")).withColumn("newest", F.col("v")).withColumn("counts", F.array().cast("array<struct<z:bigint,n:bigint>>")).withColumn("inside", none).withColumn("e", no_edges)
    for step in range(1, k + 1):
        # scan A: the newest member's count, and its arcs to and from the set
        counted = count_at_least(arcs, state.select(F.col("newest").alias("z"), F.col("vrank").alias("threshold")))
        state = state.join(counted, (F.col("newest") == F.col("z")) & (F.col("vrank") == F.col("threshold"))).withColumn("counts", F.concat("counts", F.array(F.struct(F.col("newest").alias("z"), F.col("n_at_least").alias("n"))))).drop("z", "threshold", "n_at_least")
        if step > 1:
            pairs = state.select("trial", "newest", F.explode("s").alias("other")).where("other != newest")
            pairs = pairs.select("trial", F.explode(F.array(F.struct(F.col("newest").alias("src"), F.col("other").alias("dst")), F.struct(F.col("other").alias("src"), F.col("newest").alias("dst")))).alias("p")).select("trial", "p.src", "p.dst")
            edge = F.when(F.col("src") < F.col("dst"), F.struct(F.col("src").alias("a"), F.col("dst").alias("b")))
            hits = pairs.join(asked(pairs.select("src")).select("src", "dst", "pos"), ["src", "dst"]).groupBy("trial").agg(F.collect_list(F.struct(F.col("src").alias("z"), "pos")).alias("more"), F.collect_list(edge).alias("new_e"))
            state = state.join(hits, "trial", "left").withColumn("inside", F.concat("inside", F.coalesce("more", none))).withColumn("e", F.concat("e", F.coalesce("new_e", no_edges))).drop("more", "new_e")
        ledger.logical_passes += 1
        ledger.full_scans += 0 if indexed else 1
        ledger.partial_scans += 1 if indexed else 0
        if step == k:
            final = state.withColumn("dg", F.transform("counts", lambda c: c["n"])).withColumn("e", F.array_sort("e"))  # counts came in the order of s
            return write_scratch(final.drop("newest", "counts", "inside"), "trials")
        # the draw: a place in the cut, members in the order they came
        free = F.transform("counts", lambda c: F.struct(c["z"].alias("z"), (c["n"] - F.size(F.filter("inside", lambda e: e["z"] == c["z"]))).alias("n")))
        state = state.withColumn("free", free).withColumn("cut", F.aggregate("free", F.lit(0).cast("bigint"), lambda t, f: t + f["n"]))
        state = state.where("cut > 0").withColumn("x", below(F.col("cut"), seed, "place", step, F.col("trial")).cast("bigint"))
        walk = F.aggregate(
            "free",
            F.struct(F.col("x").alias("left"), F.lit(None).cast("bigint").alias("z"), F.lit(None).cast("bigint").alias("at")),
            lambda t, f: F.when(t["z"].isNotNull(), t).when(t["left"] < f["n"], F.struct(t["left"].alias("left"), f["z"].alias("z"), t["left"].alias("at"))).otherwise(F.struct((t["left"] - f["n"]).alias("left"), t["z"].alias("z"), t["at"].alias("at"))),
        )
        state = state.withColumn("w", walk)
        own = F.array_sort(F.transform(F.filter("inside", lambda e: e["z"] == F.col("w.z")), lambda e: e["pos"]))
        state = state.withColumn("pos", F.aggregate(own, F.col("w.at"), lambda t, p: F.when(p <= t, t + 1).otherwise(t))).withColumn("z", F.col("w.z")).drop("free", "cut", "x", "w")
        state = write_scratch(state, "trials")
        # scan B: who stands there
        got = fetch_position(asked(state.select(F.col("z").alias("src"))), state.select("trial", "z", "pos")).select("trial", F.col("w").alias("new"))
        state = write_scratch(state.drop("z", "pos").join(got, "trial").withColumn("s", F.concat("s", F.array("new"))).withColumn("newest", F.col("new")).drop("new"), "trials")
        ledger.logical_passes += 1
        ledger.full_scans += 0 if indexed else 1
        ledger.partial_scans += 1 if indexed else 0
    return state


def grow(starts: DataFrame, arcs: DataFrame, k: int, seed: int, schedule: str = "two_pass", ledger: Ledger | None = None) -> DataFrame:
    """trial, v, vrank, d, s: sets of k vertices, each step a uniform edge of the cut. Schedules that count each step add e and dg, as materialise() and later_degrees() do."""
    ledger = ledger or Ledger("growth")
    if schedule not in SCHEDULES:
        raise ValueError(schedule)
    if schedule in ("one_pass", "naive"):
        return _grow_one_pass(starts, arcs, k, seed, schedule == "naive", ledger)
    return _grow_two_pass(starts, arcs, k, seed, schedule == "indexed", ledger)


def materialise(trials: DataFrame, arcs: DataFrame) -> DataFrame:
    """Adds e: the edges among s, from one shared lookup of all pairs."""
    if "e" in trials.columns:
        return trials
    pairs = trials.select("trial", "s", F.explode("s").alias("src")).select("trial", "src", F.explode("s").alias("dst")).where("src < dst")
    found = pairs.join(arcs.select("src", "dst"), ["src", "dst"]).groupBy("trial").agg(F.array_sort(F.collect_list(F.struct(F.col("src").alias("a"), F.col("dst").alias("b")))).alias("e"))
    return trials.join(found, "trial")


def later_degrees(trials: DataFrame, arcs: DataFrame) -> DataFrame:
    """Adds dg: each member's degree among vertices from the start's rank on, in the order of s."""
    if "dg" in trials.columns:
        return trials
    asks = trials.select("trial", "vrank", F.posexplode("s").alias("i", "z"))
    counted = count_at_least(arcs, asks.select("z", F.col("vrank").alias("threshold")))
    got = asks.join(counted, (asks["z"] == counted["z"]) & (asks["vrank"] == counted["threshold"])).groupBy("trial").agg(F.array_sort(F.collect_list(F.struct("i", "n_at_least"))).alias("x"))
    return trials.join(got.select("trial", F.transform("x", lambda e: e["n_at_least"]).alias("dg")), "trial")


def with_growth_probability(trials: DataFrame, arcs: DataFrame) -> DataFrame:
    """Adds e, dg and q: the probability that growth from v makes s."""
    ship_package(trials.sparkSession)
    full = later_degrees(materialise(trials, arcs), arcs)
    return full.withColumn("q", growth_probability_udf("v", "s", "dg", "e"))


def accept(trials: DataFrame, k: int, eps: float, seed: int) -> DataFrame:
    """Adds accept_prob and accepted. The ratio of the common share to p(v) q is 1 / ((k-1)! (1+eps)^(k-1) d^(k-1) q): the sum of weights drops out."""
    ratio = 1 / (F.lit(acceptance_constant(k, eps)) * F.pow(F.col("d").cast("double"), k - 1) * F.col("q"))
    return trials.withColumn("accept_prob", ratio).withColumn("accepted", unit(seed, "accept", F.col("trial")) < F.col("accept_prob"))


def sample(pre: Prepared, trials: int, seed: int, schedule: str = "two_pass", first_trial: int = 0, ledger: Ledger | None = None) -> DataFrame:
    """trial, v, s (sorted), e, q, accept_prob, accepted."""
    ledger = ledger or Ledger("sampling")
    grown = grow(draw_starts(pre, trials, seed, first_trial), pre.arcs, pre.k, seed, schedule, ledger)
    if schedule in ("one_pass", "naive"):
        ledger.logical_passes += 1  # degrees and edges of the final sets; the other schedules have counted them
        ledger.full_scans += 1
    ledger.trials += trials
    ledger.hold(0, pre.k, trials=trials)
    judged = accept(with_growth_probability(grown, pre.arcs), pre.k, pre.eps, seed)
    return judged.withColumn("s", F.array_sort("s")).select("trial", "v", "s", "e", "q", "accept_prob", "accepted")


def sample_until(pre: Prepared, target: int = 100, seed: int = 1, schedule: str = "indexed", first_batch: int | None = None, most_batches: int = 20) -> tuple[DataFrame, Ledger]:
    """The first `target` accepted trials by number, so that stopping adds no bias; batches follow the observed share."""
    ledger, done, size, kept = Ledger("sampling until"), 0, first_batch or 4 * target, None
    if not pre.z:
        return sample(pre, 0, seed, schedule), ledger.close()
    for _ in range(most_batches):
        batch = write_scratch(sample(pre, size, seed, schedule, done, ledger).where("accepted"), "accepted")
        kept = batch if kept is None else kept.unionByName(batch)
        done += size
        got = kept.count()
        if got >= target:
            break
        size = int(min(1_000_000, max(size, 1.3 * (target - got) * done / max(got, 1))))
    out = write_scratch(kept.orderBy("trial").limit(target), "sample")
    last = out.agg(F.max("trial")).first()[0]
    ledger.trials, ledger.accepted = (last + 1) if last is not None and out.count() == target else done, out.count()
    return out, ledger.close()


def grow_only(pre: Prepared, trials: int, seed: int, schedule: str = "indexed") -> DataFrame:
    """Sets as growth makes them, without the correction: what the acceptance step is for."""
    return materialise(grow(draw_starts(pre, trials, seed), pre.arcs, pre.k, seed, schedule), pre.arcs).withColumn("s", F.array_sort("s")).select("trial", "v", "s", "e")


def set_rejection(g: Graph, k: int, trials: int, seed: int) -> DataFrame:
    """trial, s, connected: uniform sets of k vertices, kept if connected. Of n over k sets few are; the other extreme of proposals."""
    from graphletlab.operators.graph import global_rank

    n = g.n
    ids = write_scratch(global_rank(g.vertices.select("v"), [F.col("v")], "at"), "numbered-vertices")
    draws = g.edges.sparkSession.range(trials).withColumnRenamed("id", "trial")
    # distinct places by drawing from what is left: the j-th draw steps over the sorted earlier ones
    state = draws.withColumn("at", F.array().cast("array<bigint>"))
    for j in range(k):
        x = (h48(seed, "set", j, F.col("trial")) % (n - j)).cast("bigint")
        state = state.withColumn("at", F.array_sort(F.concat("at", F.array(F.aggregate("at", x, lambda t, p: F.when(p <= t, t + 1).otherwise(t))))))
    sets = state.select("trial", F.explode("at").alias("at")).join(ids, "at").groupBy("trial").agg(F.array_sort(F.collect_list("v")).alias("s"))
    pairs = sets.select("trial", "s", F.explode("s").alias("src")).select("trial", "src", F.explode("s").alias("dst")).where("src < dst")
    edges = pairs.join(g.edges, ["src", "dst"]).groupBy("trial").agg(F.collect_list(F.struct("src", "dst")).alias("e"))
    joined = sets.join(edges, "trial", "left")
    reach = F.slice("s", 1, 1)
    e = F.coalesce("e", F.array().cast("array<struct<src:bigint,dst:bigint>>"))
    for _ in range(k - 1):
        reach = F.aggregate(e, reach, lambda r, x: F.when(F.array_contains(r, x["src"]) | F.array_contains(r, x["dst"]), F.array_union(r, F.array(x["src"], x["dst"]))).otherwise(r))
    return joined.select("trial", "s", (F.size(reach) == k).alias("connected"))


def local_sample(src, dst, k: int, accepted: int, seed: int, most_trials: int = 1_000_000, eps: float = 0.0) -> list[tuple[int, list[int]]]:
    """(trial, members) of accepted trials over the edges in arrays, with the exact order."""
    adj = local_peel.Adjacency(src, dst)
    taken = local_peel.exact(adj)
    rank = {v: i for i, (v, _) in enumerate(taken)}
    ids = adj.ids.tolist()
    near = {ids[i]: [ids[j] for j in adj.near(i)] for i in range(adj.n)}
    later = {v: sorted((w for w in near[v] if rank[w] > rank[v]), key=rank.get) for v in ids}

    def big(v):
        seen, todo = {v}, [v]
        while todo and len(seen) < k:
            for w in near[todo.pop()]:
                if rank[w] >= rank[v] and w not in seen:
                    seen.add(w)
                    todo.append(w)
        return len(seen) >= k

    starts = [v for v in ids if later[v] and big(v)]
    weights = [len(later[v]) ** (k - 1) for v in starts]
    draw, rows, trial = random.Random(seed), [], 0
    while starts and len(rows) < accepted and trial < most_trials:
        v = draw.choices(starts, weights)[0]
        s = [v]
        while len(s) < k:
            cut = [w for z in s for w in near[z] if rank[w] >= rank[v] and w not in s]
            s.append(draw.choice(cut))
        inside = [(a, b) for i, a in enumerate(s) for b in s[i + 1 :] if b in near[a]]
        q = growth_probability(v, s, {z: sum(rank[w] >= rank[v] for w in near[z]) for z in s}, inside)
        if draw.random() < 1 / (acceptance_constant(k, eps) * len(later[v]) ** (k - 1) * q):
            rows.append((trial, sorted(s)))
        trial += 1
    return rows


def in_memory_sampler(g: Graph, k: int, accepted: int, seed: int, edge_budget: int = TASK_EDGES, most_trials: int = 1_000_000) -> DataFrame:
    """trial, s: the two-phase sampler in one task with the exact order, as the reference for graphs that fit."""
    if g.m > edge_budget:
        raise TooLarge(f"{g.m} edges exceed the budget of {edge_budget}")

    def work(src, dst, alone, _):
        rows = local_sample(src, dst, k, accepted, seed, most_trials)
        return pa.table({"trial": pa.array([r[0] for r in rows], pa.int64()), "s": pa.array([r[1] for r in rows], pa.list_(pa.int64()))})

    return _in_one_task(g.edges, None, work, "trial bigint, s array<bigint>")


def expected_success(pre: Prepared, n_k: float) -> float:
    """The share of trials that are accepted, given the exact number of graphlets."""
    return exact_success(n_k, pre.z, pre.k, pre.eps)
