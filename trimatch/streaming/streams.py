"""Streams: targets against a static set, running answers, map maintenance, windowed measures."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from pathlib import Path

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.stateful_processor import StatefulProcessor, StatefulProcessorHandle

from trimatch.operators.kernel import Spec
from trimatch.operators.query import match
from trimatch.operators.space import MetricSpace
from trimatch.plans.storage import Workspace

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, path: str, schema: str = EVENTS) -> DataFrame:
    """The events table as a stream of files, its times as UTC timestamps (watermarks refuse the kind without a zone)."""
    folder, name = str(Path(path).parent), Path(path).name
    rows = spark.readStream.schema(schema).option("pathGlobFilter", name).parquet(folder)
    return rows.withColumn("ts", F.col("ts").cast("timestamp"))


def run_available(df: DataFrame, sink: Callable[[DataFrame, int], None] | None, checkpoint: str, name: str | None = None, mode: str = "append"):
    """Run a stream over what is there and stop: into foreachBatch(sink), or the memory table `name`."""
    writer = df.writeStream.outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True)
    query = (writer.foreachBatch(sink) if sink else writer.format("memory").queryName(name)).start()
    query.awaitTermination()
    return query


def stream_match(stream: DataFrame, space: MetricSpace, spec: Spec, out: str, checkpoint: str, *, mode: str = "head_sweep", **options) -> None:
    """Answer every target (target_id, payload...) of a stream against a static set; each batch's answers are written under its own
    number, so a batch that is run again replaces what it wrote."""

    def one(batch: DataFrame, number: int) -> None:
        match(space, batch, spec, mode=mode, **options).answers.write.mode("overwrite").parquet(f"{out}/batch={number}")

    run_available(stream, one, checkpoint)


class RunningTopK(StatefulProcessor):
    """The k closest of all that a target has seen so far; the threshold is kept in its state."""

    def __init__(self, k: int):
        self.k = k

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.best = handle.getListState("best", "obj_id long, dist double")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        held = [(float(d), int(o)) for o, d in self.best.get()] if self.best.exists() else []
        for f in rows:
            held += list(zip(f["dist"].astype(float), f["obj_id"].astype(int), strict=True))
            held = sorted(set(held))[: self.k]
        self.best.put([(o, d) for d, o in held])
        yield pd.DataFrame({"target_id": [key[0]] * len(held), "obj_id": [o for _, o in held], "dist": [d for d, _ in held], "rank": range(1, len(held) + 1)})

    def close(self) -> None:
        pass


def running_topk(pairs: DataFrame, k: int) -> DataFrame:
    """(target_id, obj_id, dist, rank) after each batch, from a stream of paid pairs (target_id, obj_id, dist). Needs the RocksDB state
    store (spark.sql.streaming.stateStore.providerClass)."""
    return pairs.groupBy("target_id").transformWithStateInPandas(
        statefulProcessor=RunningTopK(k), outputStructType="target_id long, obj_id long, dist double, rank int", outputMode="Update", timeMode="None"
    )


def windowed_closest(events: DataFrame, value: float, width: str = "1 hour", slide: str | None = None, late: str = "10 minutes") -> DataFrame:
    """The event whose value is closest to a target value, in each tumbling or sliding window; events later than the watermark are
    dropped."""
    window = F.window("ts", width, slide) if slide else F.window("ts", width)
    d = F.abs(F.round(F.col("value") * 100).cast("bigint") - F.lit(round(value * 100)))
    grouped = events.withWatermark("ts", late).groupBy(window.alias("w"))
    best = grouped.agg(F.min(F.struct(d.alias("dist"), F.col("event_id"))).alias("x"), F.count("*").alias("n"))
    return best.select(F.col("w.start").alias("start"), F.col("x.event_id").alias("event_id"), F.col("x.dist").alias("dist"), "n")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "10 minutes") -> DataFrame:
    """Events of each user's sessions."""
    grouped = events.withWatermark("ts", late).groupBy("user_id", F.session_window("ts", gap).alias("w"))
    return grouped.agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("stop"), "n")


def near_in_time(left: DataFrame, right: DataFrame, seconds: int, cents: int, late: str = "10 minutes") -> DataFrame:
    """Stream-stream join: pairs within so many seconds and cents, on a shared value bucket (each right row goes to the buckets its
    neighbours may lie in)."""
    unit = max(1, cents)
    c = lambda p: F.round(F.col(f"{p}value") * 100).cast("bigint")
    a = left.select(F.col("event_id").alias("a_id"), F.col("ts").alias("a_ts"), F.col("value").alias("a_value")).withWatermark("a_ts", late)
    b = right.select(F.col("event_id").alias("b_id"), F.col("ts").alias("b_ts"), F.col("value").alias("b_value")).withWatermark("b_ts", late)
    a = a.withColumn("bucket", F.floor(c("a_") / unit))
    b = b.withColumn("bucket", F.explode(F.array(*[F.floor(c("b_") / unit) + k for k in (-1, 0, 1)])))
    near = (F.col("b_ts") >= F.col("a_ts") - F.expr(f"interval {seconds} seconds")) & (F.col("b_ts") <= F.col("a_ts") + F.expr(f"interval {seconds} seconds"))
    return a.join(b, (a["bucket"] == b["bucket"]) & near & (F.col("a_id") < F.col("b_id")) & (F.abs(c("a_") - c("b_")) <= cents)).select("a_id", "b_id")


def without_repeats(events: DataFrame, late: str = "10 minutes") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def maintain_stream(edges: DataFrame, start, checkpoint: str) -> list:
    """Apply a stream of known distances (i, j, d) to a BoundsMap, batch by batch; returns the maps, the last one current."""
    maps = [start]
    ws = Workspace(edges.sparkSession, "maintain")

    def one(batch: DataFrame, number: int) -> None:
        kept = ws.save(batch, f"edges-{number}")
        maps.append(maps[-1].add_known(kept))

    run_available(edges, one, checkpoint)
    return maps
