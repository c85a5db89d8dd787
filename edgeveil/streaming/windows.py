"""Edges as a stream: one row per event, windows in event time behind a watermark.

Windows are released once they are closed, so each event is read for one release in tumbling
windows, and for as many as overlap in sliding ones (`measures.window_ledger`). Rows
behind the watermark are dropped; `progress` counts them.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from edgeveil.functions.channel import Budget
from edgeveil.functions.noise import Noise
from edgeveil.operators import estimators as est
from edgeveil.operators.exact import exact
from edgeveil.sources.graphs import BipartiteGraph, moved_once, shared_dir

DELAY = "1 hour"
SECONDS = {"hour": 3600, "day": 86400}


def edge_stream(spark: SparkSession, path: str, delay: str = DELAY, files: int = 1000) -> DataFrame:
    """(u, v, ts): user and hour of the month of every event in a growing folder of Parquet files."""
    schema = spark.read.parquet(path).schema
    e = spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(path)
    hour = (F.day("ts") - 1) * 24 + F.hour("ts")
    return e.select(F.col("user_id").alias("u"), hour.cast("long").alias("v"), F.col("ts").cast("timestamp").alias("ts")).withWatermark("ts", delay)


def distinct_edges(stream: DataFrame) -> DataFrame:
    """Each edge once within the watermark."""
    return stream.dropDuplicatesWithinWatermark(["u", "v"])


def degrees(stream: DataFrame, window: str = "1 day", slide: str | None = None) -> DataFrame:
    """(start, end, u, events): events of a vertex per tumbling or sliding window."""
    w = F.window("ts", window, slide) if slide else F.window("ts", window)
    return stream.groupBy(w.alias("w"), "u").agg(F.count("*").alias("events")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "u", "events")


def sessions(stream: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """(start, end, u, events): runs of a vertex's events with gaps shorter than `gap`."""
    return stream.groupBy(F.session_window("ts", gap).alias("w"), "u").agg(F.count("*").alias("events")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "u", "events")


def noisy(counts: DataFrame, eps: float, noise: Noise) -> DataFrame:
    """degrees with Laplace noise keyed by vertex and window."""
    keyed = counts.withColumn("seed", F.lit(noise.seeds[0]).cast("long"))
    return keyed.select("start", "end", "u", (F.col("events") + noise.laplace(1 / eps, "window", F.col("u"), F.unix_timestamp("start"))).alias("d"))


def window_edges(stream: DataFrame, window: str = "10 days") -> DataFrame:
    """(start, u, v): the distinct edges of each tumbling window."""
    return stream.groupBy(F.window("ts", window).alias("w"), "u", "v").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "u", "v")


def known_neighbours(stream: DataFrame, timeout: str = "2 days") -> DataFrame:
    """(u, events, neighbours): running totals of a vertex's events and distinct neighbours, one row per vertex and batch; the bitset of a vertex goes after `timeout` without events."""
    step = pd.Timedelta(timeout)

    def update(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        events, bits = state.get if state.exists else (0, "0")
        held, last = int(bits, 16), None
        for b in batches:
            events += len(b)
            for v in b["v"].unique():
                held |= 1 << int(v)
            top = b["ts"].max()
            last = top if last is None or top > last else last
        state.update((events, f"{held:x}"))
        ends = int((last + step).timestamp() * 1000)
        state.setTimeoutTimestamp(max(ends, state.getCurrentWatermarkMs() + 1))
        yield pd.DataFrame({"u": [key[0]], "events": [events], "neighbours": [held.bit_count()]})

    return stream.groupBy("u").applyInPandasWithState(update, "u long, events long, neighbours long", "events long, bits string", "append", GroupStateTimeout.EventTimeTimeout)


def to_table(stream: DataFrame, name: str, mode: str = "append") -> tuple[DataFrame, list[dict]]:
    """Runs a stream over what is there now -> (what it released, progress of its batches)."""
    import uuid

    spark = stream.sparkSession
    path = f"{shared_dir(spark)}/stream-{name}-{uuid.uuid4().hex}"
    q = stream.writeStream.format("parquet").option("path", f"{path}/out").option("checkpointLocation", f"{path}/state").outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{path}/out"), list(q.recentProgress)


def for_each_window(stream: DataFrame, run: Callable[[DataFrame, int], None], name: str) -> None:
    """Calls run(rows, batch) with the windows that each batch closes."""
    import uuid

    path = f"{shared_dir(stream.sparkSession)}/stream-{name}-{uuid.uuid4().hex}"
    stream.writeStream.foreachBatch(run).option("checkpointLocation", path).outputMode("append").trigger(availableNow=True).start().awaitTermination()


def late_rows(progress: list[dict]) -> int:
    """Rows that came behind the watermark."""
    return sum(op.get("numRowsDroppedByWatermark", 0) for p in progress for op in (p.get("stateOperators") if isinstance(p, dict) else p.stateOperators) or [])


def window_estimates(stream: DataFrame, n1: int, n2: int, p: int, q: int, budget: Budget, kind: str = "md5", window: str = "10 days", methods: tuple[str, ...] = ("all_centre_dual",)) -> DataFrame:
    """(start, method, estimate, truth) of every closed tumbling window. The windows a batch closes are runs of one pass: a window's number is its seed."""
    spark = stream.sparkSession
    rows: list[tuple] = []

    def run(batch: DataFrame, _: int) -> None:
        e = batch.withColumn("seed", F.unix_timestamp("start")).select("seed", "u", "v")
        seeds = sorted(r["seed"] for r in e.select("seed").distinct().collect())  # closed windows
        if seeds:
            g = BipartiteGraph(e, n1, n2)  # a graph for each window
            with moved_once(batch.sparkSession):
                truth = {r["seed"]: float(r["n"]) for r in exact(g, p, q, "upper").collect()}
            for r in est.estimates(g, p, q, budget, Noise(tuple(seeds), kind), methods).collect():
                rows.append((r["seed"], r["method"], r["estimate"], truth.get(r["seed"], 0.0)))

    for_each_window(window_edges(stream, window), run, "estimates")
    out = spark.createDataFrame(rows, "seed long, method string, estimate double, truth double")
    return out.select(F.col("seed").alias("start"), "method", "estimate", "truth")
