"""Single passes as streams: one availableNow run over an edge folder is one pass; a second pass starts anew with its own checkpoint."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphletlab.functions.draws import h48
from graphletlab.operators.graph import to_arcs
from graphletlab.session import scratch_path


def edge_stream(spark: SparkSession, path: str, max_files: int = 1000) -> DataFrame:
    return spark.readStream.schema("src bigint, dst bigint").option("maxFilesPerTrigger", max_files).parquet(path)


def run_once(stream: DataFrame, name: str, mode: str = "complete") -> DataFrame:
    """Runs a stream to its end; the last complete result, as a table in the shared folder. Earlier results are overwritten."""
    spark = stream.sparkSession
    path = scratch_path(spark, f"stream-result-{name}")
    last: list[str] = []

    def work(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/{number}")
        last[:] = [f"{path}/{number}"]

    write_pass(stream, work, name, mode)
    return spark.read.schema(stream.schema).parquet(last[0]) if last else spark.createDataFrame([], stream.schema)


def appended(stream: DataFrame, name: str) -> DataFrame:
    """Runs a stream of rows that stay to its end; all of them."""
    spark = stream.sparkSession
    path = scratch_path(spark, f"stream-rows-{name}")
    write_pass(stream, lambda batch, number: batch.write.mode("overwrite").parquet(f"{path}/batch={number}"), name, "append")
    return spark.read.schema(stream.schema).parquet(f"{path}/batch=*")


def latest(stream: DataFrame, name: str, key: list[str]) -> DataFrame:
    """Runs a stream of updates to its end; each key's last row."""
    spark = stream.sparkSession
    path = scratch_path(spark, f"stream-updates-{name}")
    write_pass(stream, lambda batch, number: batch.withColumn("__batch", F.lit(number)).write.mode("overwrite").parquet(f"{path}/{number}"), name, "update")
    rest = [c for c in stream.columns if c not in key]
    rows = spark.read.parquet(f"{path}/*")
    return rows.groupBy(*key).agg(F.max_by(F.struct(*rest), "__batch").alias("x")).select(*key, "x.*")


def count_late(stream: DataFrame, ts: str, allowed_seconds: int) -> tuple[int, int]:
    """Rows that come more than so many seconds behind the latest row of earlier batches, and all rows."""
    late, total, mark, seen = 0, 0, None, -1

    def work(batch: DataFrame, number: int) -> None:
        nonlocal late, total, mark, seen
        if number <= seen:
            return
        limit = F.lit(mark) - F.expr(f"interval {allowed_seconds} seconds") if mark is not None else None
        behind = (F.col(ts) < limit) if limit is not None else F.lit(False)
        r = batch.agg(F.count("*").alias("n"), F.sum(behind.cast("bigint")).alias("late"), F.max(ts).alias("top")).first()
        late, total, seen = late + (r["late"] or 0), total + r["n"], number
        mark = max(x for x in (mark, r["top"]) if x is not None) if r["top"] is not None or mark is not None else None

    write_pass(stream, work, "late")
    return late, total


def write_pass(stream: DataFrame, work, name: str, mode: str = "append") -> None:
    """Runs a stream to its end, giving each batch to work(frame, number); work must cope with a batch that comes again."""
    q = stream.writeStream.outputMode(mode).foreachBatch(work).option("checkpointLocation", scratch_path(stream.sparkSession, f"stream-{name}")).trigger(availableNow=True).start()
    q.awaitTermination()


def stream_degrees(edges: DataFrame) -> DataFrame:
    """v, deg so far."""
    return to_arcs(edges).groupBy(F.col("src").alias("v")).agg(F.count("*").alias("deg"))


def stream_forward_degrees(edges: DataFrame, order: DataFrame) -> DataFrame:
    """v, d so far, given an order (v, rank): half of the weights' one pass, with a static table joined to the stream."""
    a = order.select(F.col("v").alias("src"), F.col("rank").alias("x"))
    b = order.select(F.col("v").alias("dst"), F.col("rank").alias("y"))
    ranked = edges.join(a, "src").join(b, "dst")
    return ranked.groupBy(F.when(F.col("x") < F.col("y"), F.col("src")).otherwise(F.col("dst")).alias("v")).agg(F.count("*").alias("d"))


def stream_top_neighbors(edges: DataFrame, order: DataFrame, k: int):
    """v, nbr so far: the k-1 neighbours that come last in the order, kept by vertex as bounded state."""
    a = order.select(F.col("v").alias("dst"), F.col("rank"))
    arcs = to_arcs(edges).join(a, "dst").select("src", "dst", "rank")

    def update(key, frames, state):
        kept = list(zip(*state.get)) if state.exists else []
        for f in frames:
            kept = sorted({*kept, *zip(f["rank"].tolist(), f["dst"].tolist())}, reverse=True)[: k - 1]
        import pandas as pd

        state.update(([r for r, _ in kept], [v for _, v in kept]))
        yield pd.DataFrame({"v": [key[0]], "ranks": [[r for r, _ in kept]], "nbr": [[v for _, v in kept]]})

    return arcs.groupBy("src").applyInPandasWithState(update, "v bigint, ranks array<bigint>, nbr array<bigint>", "ranks array<bigint>, nbr array<bigint>", "update", "NoTimeout")


def stream_cut_reservoir(edges: DataFrame, trials: DataFrame, seed: int, step: int, order: DataFrame) -> DataFrame:
    """trial, new so far: one growth step of all trials (trial, vrank, s) over one pass; the least draw stays."""
    rank = order.select(F.col("v").alias("dst"), "rank")
    members = trials.select("trial", "vrank", "s", F.explode("s").alias("src"))
    cut = to_arcs(edges).join(rank, "dst").join(members, "src").where((F.col("rank") >= F.col("vrank")) & ~F.array_contains("s", F.col("dst")))
    return cut.groupBy("trial").agg(F.min_by("dst", F.struct(h48(seed, "edge", step, F.col("trial"), F.col("src"), F.col("dst")).alias("draw"), F.col("src"), F.col("dst"))).alias("new"))


def event_edges(events: DataFrame, late: str = "1 hour") -> DataFrame:
    """user_id, ts, event_id with a watermark, repeats within it dropped; ts as a timestamp with zone, as watermarks ask for."""
    return events.select(F.col("user_id").cast("bigint").alias("user_id"), F.col("ts").cast("timestamp").alias("ts"), "event_id", "event_type").withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def window_counts(events: DataFrame, width: str = "10 minutes", slide: str | None = None) -> DataFrame:
    """Events by window and type: tumbling, or sliding with a slide."""
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return events.groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def session_counts(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """Events by user and session."""
    return events.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


def meeting_edges(left: DataFrame, right: DataFrame, seconds: int = 600) -> DataFrame:
    """Users whose events follow within a time, as a join of two watermarked streams of event_edges(): an equality on buckets of that width,
    each event on the right standing in its own and the one before."""
    bucket = F.floor(F.col("ts").cast("double") / seconds).cast("bigint")
    a = left.select(F.col("user_id").alias("src"), F.col("ts").alias("t1"), bucket.alias("k1"))
    b = right.select(F.col("user_id").alias("dst"), F.col("ts").alias("t2"), F.explode(F.array(bucket, bucket - 1)).alias("k2"))
    return a.join(b, F.expr(f"k1 = k2 AND t2 > t1 AND t2 <= t1 + interval {seconds} seconds AND src < dst")).select("src", "dst")
