"""Queries of measures, bounds, streams and of the surface for users. Most return what a text can work out too; where a result is
random, the query says whether it lies where theory puts it, and the text is the row that says so."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphletlab import api
from graphletlab.functions.draws import h48, h48_sql
from graphletlab.operators import buckets as bk
from graphletlab.operators import exact as ex
from graphletlab.operators import features as ft
from graphletlab.operators import local_peel
from graphletlab.operators import lower_bounds as lb
from graphletlab.operators import orders as od
from graphletlab.operators import sampling as sm
from graphletlab.operators.graph import Graph, induced, max_degree, ranked_arcs, suffix_neighbors
from graphletlab.operators.pass_model import batches
from graphletlab.plans import ledger as lg
from graphletlab.plans import sql_texts as q
from graphletlab.plans.catalog import _SIZE, graph_size
from graphletlab.plans.registry import DENSE, MID, SEED, SPARSE, graph_of, query, static_of, table
from graphletlab.session import scratch_path, write_scratch
from graphletlab.sources.edges import register_sources
from graphletlab.sources.table_graphs import table_graph
from graphletlab.streaming import passes as st

# ---- orders ------------------------------------------------------------------------------------------------------


@query(q.static(MID) + "select dst as w from ranked where src = (select v from ord where rank = 5) and dst_rank >= 20", "suffix_neighbors")
def suffix_neighbors_query(spark, sf_dir):
    g, order = static_of(spark, sf_dir, MID)
    return suffix_neighbors(write_scratch(ranked_arcs(g, order), "ranked-arcs"), order.where("rank = 5").first()["v"], 20)


@query("select 0::bigint as mismatches")
def core_numbers_agree(spark, sf_dir):
    """Cores by rounds over tables and by single removals in one task."""
    g = graph_of(spark, sf_dir, MID)
    a, b = od.core_numbers(g).select("v", "core"), od.core_order(g).select("v", "core")
    return a.exceptAll(b).unionByName(b.exceptAll(a)).agg(F.count("*").alias("mismatches"))


@query("select 0::bigint as mismatches, true as some")
def shave_over_tables(spark, sf_dir):
    """The first level of the batched order, emptied by steps over tables (groups, members with few neighbours in their group, one batch
    after the other) and in one task: the same vertices in the same calls and batches."""
    g, eps = graph_of(spark, sf_dir, MID), 2.0
    params, delta = lg.peel_params(eps), max_degree(g)
    level = write_scratch(g.vertices.where(F.col("deg") >= delta / (1 + params["alpha"]) - 1e-9), "level")
    edges = write_scratch(induced(g.edges, level), "level-edges")
    far = od._shave_distributed(level, edges, delta, SEED, 0, params, lg.Ledger()).select("v", "shave", "batch")

    def work(src, dst, v, x):
        adj = local_peel.Adjacency(src, dst, v)
        deg = x[v.argsort()].copy()
        taken, _ = local_peel.shave_level(adj, deg, deg.argsort(), delta, SEED, 0, params)
        return od._log([(int(adj.ids[i]), 0, c, b, delta, 0) for i, c, b, _ in taken])

    near = od._in_one_task(edges, level.select("v", F.col("deg").alias("x")), work, od.LOG).select("v", "shave", "batch")
    odd = far.exceptAll(near).unionByName(near.exceptAll(far)).agg(F.count("*").alias("mismatches"))
    return odd.crossJoin(near.agg((F.count("*") > 0).alias("some")))  # single rows


@query("select 0::bigint as violations, true as complete")
def order_low_memory(spark, sf_dir):
    """The batched order without loading the rest at the end: the guarantee holds, and every vertex is in it."""
    g = graph_of(spark, sf_dir, MID)
    order = write_scratch(od.batched_order(g, 2.0, 3, finish_in_memory=False)[0], "order")
    bad = od.check_order(g, order, 2.0).agg(F.count("*").alias("violations"))
    return bad.withColumn("complete", F.lit(order.select("v").distinct().count() == g.n))


@query("select 0::bigint as violations, true as dropped_some")
def order_early_drop(spark, sf_dir):
    """The batched order when a call first drops what earlier batches have brought below the level: no more calls than without."""
    g = graph_of(spark, sf_dir, DENSE)
    order, led = od.batched_order(g, 0.5, 3, finish_in_memory=False, early_drop=True)
    plain = od.batched_order(g, 0.5, 3, finish_in_memory=False)[1]
    bad = od.check_order(g, write_scratch(order, "order"), 0.5).agg(F.count("*").alias("violations"))
    return bad.withColumn("dropped_some", F.lit(led.shaves <= plain.shaves))


@query("select 0::bigint as violations")
def order_hybrid(spark, sf_dir):
    """The budgeted order that takes a level by batches where its own round would take too few."""
    g = graph_of(spark, sf_dir, DENSE)
    order, _ = od.budgeted_order(g, 1.0, g.n // 2, hybrid=0.5, seed=3)
    return od.check_order(g, write_scratch(order, "order"), 1.0).agg(F.count("*").alias("violations"))


# ---- weights and shares ------------------------------------------------------------------------------------------


@query(q.static(MID, q.buckets(3), q.TRIPLES) + "select round((select count(*) from triples) / ((select z from total)::double * 2 * 1.5 ** 2), 12) as success")
def success_exact(spark, sf_dir):
    """The share of trials that are accepted, from the exact count of graphlets and the sum of weights."""
    g, order = static_of(spark, sf_dir, MID)
    pre = bk.bucket_weights(g, order, 3, 0.5)
    return spark.createDataFrame([(round(sm.expected_success(pre, ex.n_graphlets(g, 3)), 12),)], "success double")


@query("select true as shares_at_most_one, true as fewer_rejections")
def gamma_measured(spark, sf_dir):
    """With the order's own theta in place of the bound, all shares stay within one and more trials are accepted."""
    g = graph_of(spark, sf_dir, MID)
    order = write_scratch(od.exact_order(g), "order")
    runs = [sm.sample(bk.bucket_weights(g, order, 3, 1.0, mode), 300, SEED, "indexed").agg(F.max("accept_prob").alias("top"), F.sum(F.col("accepted").cast("int")).alias("n")).first() for mode in ("bound", "measured")]
    return spark.createDataFrame([(max(r["top"] for r in runs) <= 1 + 1e-9, runs[1]["n"] > runs[0]["n"])], "shares_at_most_one boolean, fewer_rejections boolean")


def _small(spark, sf_dir) -> Graph:
    """What the twelve smallest ids of the suppliers' graph have among them."""
    g = graph_of(spark, sf_dir, MID)
    few = g.vertices.orderBy("v").limit(12)
    return Graph(induced(g.edges, few)).written("small")


def _around_first(spark, sf_dir) -> Graph:
    """What the smallest id of the suppliers' graph with a graphlet of three and its eleven smallest neighbours have among them."""
    g = graph_of(spark, sf_dir, MID)
    first = g.vertices.where("deg >= 2").orderBy("v").first()
    if first is None:
        return g  # no graphlet anywhere
    near = g.arcs.where(F.col("src") == first["v"]).select(F.col("dst").alias("v")).orderBy("v").limit(11)
    few = write_scratch(near.unionByName(spark.createDataFrame([(first["v"],)], "v bigint")), "few")
    return Graph(induced(g.edges, few)).written("small")


@query("select true as uniform, true as close, true as count_in_interval")
def uniformity(spark, sf_dir):
    """Accepted sets of a small graph against all its graphlets: chi square, total variation from uniform, and the count that the accepted share gives."""
    g = _around_first(spark, sf_dir)
    cells, pre, trials = ex.n_graphlets(g, 3), bk.preprocess(g, 3, 0.5, "exact"), 6000
    got = write_scratch(sm.sample(pre, trials, SEED, "indexed").where("accepted").groupBy("s").agg(F.count("*").alias("n")), "cells")
    n = got.agg(F.sum("n")).first()[0]
    x = ft.chi_square(got, n / cells, cells)
    freq = lambda rows: rows.select(F.array_join("s", "-").alias("type"), "freq")
    tv = ft.total_variation(freq(got.withColumn("freq", F.col("n") / n)), freq(ex.enumerate_graphlets(g, 3).withColumn("freq", F.lit(1 / cells))))
    _, low, high = ft.estimate_count(n, trials, pre.gamma, 4.0)
    return spark.createDataFrame([(abs(x - (cells - 1)) < 5 * math.sqrt(2 * (cells - 1)), tv < 1.5 * math.sqrt(cells / (2 * math.pi * n)), low <= cells <= high)], "uniform boolean, close boolean, count_in_interval boolean")


@query("select 0::bigint as mismatches")
def bucket_of_members(spark, sf_dir):
    """A graphlet's bucket is that of its first vertex: by ranks over tables and one by one."""
    g, order = static_of(spark, sf_dir, MID)
    sets = ex.enumerate_graphlets(g, 3).orderBy("s").limit(500)
    rank = {r["v"]: r["rank"] for r in order.collect()}  # one small graph
    own = sets.select("s", F.explode("s").alias("v")).join(order, "v").groupBy("s").agg(F.min_by("v", "rank").alias("first"))
    return spark.createDataFrame([(sum(bk.bucket_of(list(r["s"]), rank) != r["first"] for r in own.collect()),)], "mismatches bigint")


@query(_SIZE + "select schedule, k, passes, words, batches * passes as passes_of_all from size, (values ('one_pass', 0), ('two_pass', 1), ('indexed', 1), ('naive', 0)) a(schedule, twice), lateral (select k, case when twice = 1 then 2 * k - 1 else k end::bigint as passes, (2 * k + k * (k - 1) // 2)::bigint as words, ceil(1000000 / greatest(1, n // (k * k))::double)::bigint as batches from (values (3), (4), (5)) b(k)) c")
def trial_costs(spark, sf_dir):
    """Passes of a batch and words of a trial, by schedule and k, as the ledger charges them; and passes of a million trials in batches that a memory of
    the sparse graph's n words takes."""
    rows, (n, _) = [], graph_size(spark, sf_dir)
    for schedule in sm.SCHEDULES:
        for k in (3, 4, 5):
            led = lg.Ledger()
            led.hold(0, k, trials=1)
            passes = sm.passes_of(schedule, k)
            rows.append((schedule, k, passes, led.peak_words, batches(1_000_000, n, k) * passes))
    return spark.createDataFrame(rows, "schedule string, k int, passes bigint, words bigint, passes_of_all bigint")


@query("select 3::bigint as one_pass, 5::bigint as two_pass, 5::bigint as indexed")
def passes_counted(spark, sf_dir):
    """Logical passes that the schedules' ledgers count at k = 3."""
    pre = bk.preprocess(graph_of(spark, sf_dir, MID), 3, 0.5, "exact")
    found = []
    for schedule in ("one_pass", "two_pass", "indexed"):
        led = lg.Ledger()
        sm.sample(pre, 20, SEED, schedule, ledger=led).count()
        found.append(led.logical_passes)
    return spark.createDataFrame([tuple(found)], "one_pass bigint, two_pass bigint, indexed bigint")


# ---- formulas ----------------------------------------------------------------------------------------------------

_SIZES = "size g, (values (0.25::double), (1.0)) e(eps), (values (0.0001::double), (8.0), (60.0)) w(share)"


@query(_SIZE + f"select n, eps, words, case when words >= n * lg / eps then 'large' when words >= 4 * n then 'linear' else 'too small' end as regime, greatest(1, words // 16)::bigint as trials, round(words / 256.0::double, 6) as batch_samples, 7::int as batch_passes, 2 * m <= words as edges_fit from (select *, floor(n * share)::bigint as words, greatest(log2(n), 1.0) as lg from {_SIZES})")
def tradeoff(spark, sf_dir):
    rows = []
    for n, m in [graph_size(spark, sf_dir)]:
        for eps in (0.25, 1.0):
            for share in (0.0001, 8.0, 60.0):
                words = int(n * share)
                t = lg.tradeoff(n, m, 4, eps, words)
                rows.append((n, eps, words, t["regime"], lg.plan_trials(words, 4), round(t["batch_samples"], 6), t["batch_passes"], t["edges_fit"]))
    return spark.createDataFrame(rows, "n bigint, eps double, words bigint, regime string, trials bigint, batch_samples double, batch_passes int, edges_fit boolean")


@query(_SIZE + f"select n, eps, words, round(ln(n) / eps ** 2 * case when words >= n * log2(n) / eps then 1 else greatest(ln(greatest(ln(n) / eps, 2)), ln(2)) end, 6) as order_passes, 1::bigint as weights_passes, round((m + n * 16 * log2(4)) / 1e6, 6) as weights_time_e6, round(words * m / 1e12, 6) as k_pass_time_e12, round((words * 16 + 4 * m * log2(n)) / 1e6, 6) as two_pass_time_e6, 4::bigint as passes_short, 7::bigint as passes_fast from (select *, floor(n * share)::bigint as words from {_SIZES} where share > 1)")
def predicted_cost(spark, sf_dir):
    rows = []
    for n, m in [graph_size(spark, sf_dir)]:
        for eps in (0.25, 1.0):
            for share in (8.0, 60.0):
                words = int(n * share)
                c = lg.predicted_cost(n, m, 4, eps, words)
                rows.append((n, eps, words, round(c["order_passes"], 6), c["weights_passes"], round(c["weights_time"] / 1e6, 6), round(c["k_pass_sampling_time"] / 1e12, 6), round(c["two_pass_sampling_time"] / 1e6, 6), c["sampling_passes_short"], c["sampling_passes_fast"]))
    return spark.createDataFrame(rows, "n bigint, eps double, words bigint, order_passes double, weights_passes bigint, weights_time_e6 double, k_pass_time_e12 double, two_pass_time_e6 double, passes_short bigint, passes_fast bigint")


@query(_SIZE + "select n, eps, round(12 * (1 + eps / 2) * (1 + (2 + 2 * eps + eps * eps) / eps) * ln(n / 0.01), 6) as degree from size, (values (0.25::double), (1.0)) e(eps)")
def one_call_degree(spark, sf_dir):
    """From this largest degree on, one inner call empties a level with probability 0.99."""
    n, _ = graph_size(spark, sf_dir)
    return spark.createDataFrame([(n, e, round(lg.one_shave_degree(n, e), 6)) for e in (0.25, 1.0)], "n bigint, eps double, degree double")


@query("with s as (select distinct l_returnflag as p, l_partkey as i from lineitem), a as (select i from s where p = 'A'), an as (select i from a intersect select i from s where p = 'N'), anr as (select i from an intersect select i from s where p = 'R') select 64 * ((select count(*) from a) + (select count(*) from an) + (select count(*) from anr))::bigint as bits")
def chain_cost(spark, sf_dir):
    sets = write_scratch(lb.disjointness_instance(table(spark, sf_dir, "lineitem"), "l_returnflag", "l_partkey"), "sets")
    return spark.createDataFrame([(lb.chain_cost(sets),)], "bits bigint")


@query("select 7::bigint as v, 3::bigint as deg")
def degree_gadget(spark, sf_dir):
    """A common item becomes the vertex of largest degree."""
    sets = lb.promise_instance(lb.disjointness_instance(table(spark, sf_dir, "lineitem"), "l_returnflag", "l_partkey"), 7)
    return lb.approx_max_degree(Graph(write_scratch(lb.degree_gadget(sets), "gadget")))


_KEPT = f"kept as (select src, dst from edges where {h48_sql(str(SEED), repr('sketch'), 'src', 'dst')} < {int(0.25 * (1 << 48))}), kd as (select v, count(*)::bigint as sampled from (select src as v from kept union all select dst from kept) group by v)"


@query(q.graph(SPARSE, _KEPT) + "select v, sampled from kd order by sampled desc, v limit 1")
def sketched_max_degree(spark, sf_dir):
    """A vertex of nearly the largest degree, from a sample of a quarter of the edges."""
    return lb.sketched_max_degree(graph_of(spark, sf_dir, SPARSE), 0.25, SEED)


# ---- the surface for users ---------------------------------------------------------------------------------------


@query("select 50::bigint as n, 0::bigint as bad")
def sampler_api(spark, sf_dir):
    sampler = api.GraphletSampler(k=3, eps=0.5).prepare(table_graph(spark, sf_dir, MID).edges)
    got = sampler.sample_until(50)
    bad = (F.size(F.array_distinct("s")) != 3) | (F.size("e") < 2)
    return got.agg(F.count("*").alias("n"), F.sum(bad.cast("bigint")).alias("bad"))


@query(f"select p_partkey as v, {h48_sql(str(SEED), repr('x'), 'p_partkey')} as draw from part")
def sql_h48(spark, sf_dir):
    api.register_sql(spark)
    table(spark, sf_dir, "part").createOrReplaceTempView("part_of_sql_h48")
    return spark.sql(f"select p_partkey as v, h48(concat('{SEED}:x:', p_partkey)) as draw from part_of_sql_h48")


@query(q.graph(MID, q.TRIPLES) + "select type, count(*)::bigint as n from triples group by type")
def sql_graphlet_type(spark, sf_dir):
    api.register_sql(spark)
    g = graph_of(spark, sf_dir, MID)
    ex.with_edges(ex.enumerate_graphlets(g, 3), g).createOrReplaceTempView("sets_of_sql_type")
    return spark.sql("select graphlet_type(s, e) as type, count(*) as n from sets_of_sql_type group by 1")


@query(q.graph(MID, "few as (select distinct src as v from arcs order by 1 limit 12)", "small as (select src, dst from edges where src in (select v from few) and dst in (select v from few))", "sa as (select src, dst from small union all select dst, src from small)") + "select array_to_string(s, '-') as members from (select distinct list_sort([a.src, a.dst, b.dst]) as s from sa a join sa b on a.src = b.src and a.dst < b.dst)")
def udtf_enumerate(spark, sf_dir):
    """enumerate_graphlets(table, k) in SQL."""
    api.register_sql(spark)
    _small(spark, sf_dir).edges.createOrReplaceTempView("edges_of_udtf_enumerate")
    return spark.sql("select array_join(s, '-') as members from enumerate_graphlets(table(select src, dst from edges_of_udtf_enumerate) with single partition, 3)")


@query("select 40::bigint as n, 0::bigint as bad")
def udtf_sample(spark, sf_dir):
    """sample_graphlets(table, k, eps, accepted, seed) in SQL: sets that are connected in the graph."""
    api.register_sql(spark)
    g = _small(spark, sf_dir)
    g.edges.createOrReplaceTempView("edges_of_udtf_sample")
    got = spark.sql(f"select trial, s from sample_graphlets(table(select src, dst from edges_of_udtf_sample) with single partition, 3, 0.5, 40, {SEED})")
    known = ex.enumerate_graphlets(g, 3).select("s", F.lit(True).alias("known"))
    return got.join(known, "s", "left").agg(F.count("*").alias("n"), F.sum(F.col("known").isNull().cast("bigint")).alias("bad"))


def _text_edges(spark, sf_dir, fmt) -> str:
    path = scratch_path(spark, f"edges-{fmt}")
    e = table_graph(spark, sf_dir, SPARSE).edges
    if fmt == "text":
        e.select(F.concat_ws(" ", "src", "dst").alias("value")).repartition(3).write.text(path)
    else:
        e.repartition(3).write.format(fmt).save(path)
    return path


@query(q.graph(SPARSE) + "select src, dst from edges")
def source_edge_list(spark, sf_dir):
    """The data source `edge_list` over text files."""
    register_sources(spark)
    return spark.read.format("edge_list").option("chunk", 20_000).load(_text_edges(spark, sf_dir, "text"))


def _register_formats():
    from graphletlab.sources.edges import load_edges

    for fmt in ("json", "orc", "text"):

        def run(spark, sf_dir, fmt=fmt):
            return load_edges(spark, _text_edges(spark, sf_dir, fmt), fmt, **({"schema": "src bigint, dst bigint"} if fmt == "json" else {}))

        query(q.graph(SPARSE) + "select src, dst from edges", f"scan_edges_{fmt}")(run)


_register_formats()

# ---- streams -----------------------------------------------------------------------------------------------------


def edge_folder(spark, sf_dir, name):
    path = scratch_path(spark, "edge-stream")
    table_graph(spark, sf_dir, name).edges.repartition(4, "src").write.parquet(path)
    return path


def event_stream(spark, sf_dir) -> DataFrame:
    schema = table(spark, sf_dir, "events").schema
    return spark.readStream.schema(schema).parquet(f"{sf_dir}/event[s].parquet").withColumn("ts", F.col("ts").cast("timestamp"))


@query(q.static(MID) + "select src as v, list_aggregate(list(dst_rank order by dst_rank desc), 'string_agg', ',') as top from (select *, row_number() over (partition by src order by dst_rank desc) as place from ranked) where place <= 3 group by src")
def stream_top_neighbors(spark, sf_dir):
    """Each vertex's three neighbours that come last, kept as bounded state over one pass."""
    _, order = static_of(spark, sf_dir, MID)
    out = st.latest(st.stream_top_neighbors(st.edge_stream(spark, edge_folder(spark, sf_dir, MID), 2), order, 4), "top-neighbors", ["v"])
    return out.select("v", F.array_join(F.transform("ranks", lambda r: r.cast("string")), ",").alias("top"))


@query("select 0::bigint as mismatches, true as some")
def stream_cut_reservoir(spark, sf_dir):
    """One growth step of all trials over a stream, beside the same step over a table."""
    g, order = static_of(spark, sf_dir, MID)
    pre = bk.bucket_weights(g, order, 3, 0.5)
    trials = write_scratch(sm.draw_starts(pre, 200, SEED).withColumn("s", F.array("v")), "trials")
    stream = st.run_once(st.stream_cut_reservoir(st.edge_stream(spark, edge_folder(spark, sf_dir, MID), 2), trials, SEED, 1, order), "reservoir", "complete").select("trial", "new")
    cut = trials.withColumn("src", F.explode("s")).join(pre.arcs, "src").where((F.col("dst_rank") >= F.col("vrank")) & ~F.array_contains("s", F.col("dst")))
    batch = cut.groupBy("trial").agg(F.min_by("dst", F.struct(h48(SEED, "edge", 1, F.col("trial"), F.col("src"), F.col("dst")).alias("draw"), F.col("src"), F.col("dst"))).alias("new"))
    odd = stream.exceptAll(batch).unionByName(batch.exceptAll(stream)).agg(F.count("*").alias("mismatches"))
    return odd.crossJoin(batch.agg((F.count("*") > 0).alias("some")))  # single rows


@query("select w as start, event_type, count(*)::bigint as n from (select event_type, unnest([date_trunc('hour', ts) + interval 5 minute * (extract(minute from ts)::int // 5), date_trunc('hour', ts) + interval 5 minute * (extract(minute from ts)::int // 5 - 1)]) as w from events) group by 1, 2")
def stream_sliding_counts(spark, sf_dir):
    out = st.run_once(st.window_counts(event_stream(spark, sf_dir), "10 minutes", "5 minutes"), "sliding", "complete")
    return out.select(F.col("start").cast("timestamp_ntz").alias("start"), "event_type", "n")


@query("select user_id::bigint as user_id, min(ts) as start, count(*)::bigint as n from (select *, sum(fresh) over (partition by user_id order by ts, event_id) as session from (select *, case when ts < lag(ts) over (partition by user_id order by ts, event_id) + interval 30 minute then 0 else 1 end as fresh from events)) group by user_id, session")
def stream_session_counts(spark, sf_dir):
    events = event_stream(spark, sf_dir).withColumn("user_id", F.col("user_id").cast("bigint"))
    out = st.run_once(st.session_counts(events), "sessions", "complete")
    return out.select("user_id", F.col("start").cast("timestamp_ntz").alias("start"), "n")


@query("select a.user_id::bigint as src, b.user_id::bigint as dst, count(*)::bigint as n from events a join events b on b.ts > a.ts and b.ts <= a.ts + interval 10 second and a.user_id < b.user_id group by 1, 2")
def stream_meetings(spark, sf_dir):
    """Users who follow each other within ten seconds: two watermarked streams joined."""
    side = lambda: st.event_edges(event_stream(spark, sf_dir))
    met = st.appended(st.meeting_edges(side(), side(), 10), "meetings")
    return met.groupBy("src", "dst").agg(F.count("*").alias("n"))


@query("select (select count(*) from events where ts < (select max(ts) from events where event_id % 2 = 0) - interval 1 hour and event_id % 2 = 1)::bigint as n_late, (select count(*) from events)::bigint as n_all")
def stream_late_rows(spark, sf_dir):
    """Rows that come later than the watermark allows are counted: the even events come first, then the odd ones."""
    path = scratch_path(spark, "late-events")
    events = table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    for k in (0, 1):
        events.where(F.col("event_id") % 2 == k).coalesce(1).write.mode("append").parquet(path)
    late, total = st.count_late(spark.readStream.schema(spark.read.parquet(path).schema).option("maxFilesPerTrigger", 1).parquet(path), "ts", 3600)
    return spark.createDataFrame([(late, total)], "n_late bigint, n_all bigint")
