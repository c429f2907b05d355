"""Edges that arrive: windowed counts, late data, duplicate removal, state, and versions of a graph."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.state import folder
from ..sources.graphs import from_edges

SCHEMA = "event_id long, user_id long, ts timestamp_ntz, event_type string, value double, props string"


def stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """events as a stream of files."""
    return spark.readStream.schema(SCHEMA).option("pathGlobFilter", "events.parquet").option("recursiveFileLookup", "true").parquet(sf_dir).withColumn("ts", F.col("ts").cast("timestamp"))


def _run(df: DataFrame, mode: str = "append") -> DataFrame:
    """Runs a stream over what is there and returns its rows as a table."""
    spark, name = df.sparkSession, f"out-{uuid.uuid4().hex}"
    path = f"{folder(spark)}/{name}"
    state = f"{folder(spark)}/{name}-state"
    q = df.writeStream.outputMode(mode).format("parquet").option("path", path).option("checkpointLocation", state).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.parquet(path)


def windowed_counts(spark: SparkSession, sf_dir: str, size: str = "1 day", slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """(start, event_type, n) of closed windows; the watermark drops what comes later than ``late``."""
    w = F.window("ts", size, slide or size)
    out = stream(spark, sf_dir).withWatermark("ts", late).groupBy(w, "event_type").agg(F.count("*").alias("n"))
    return _run(out.select(F.col("window.start").alias("start"), "event_type", "n"))


def sessions(spark: SparkSession, sf_dir: str, gap: str = "6 hours") -> DataFrame:
    out = stream(spark, sf_dir).withWatermark("ts", "1 hour").groupBy("user_id", F.session_window("ts", gap)).agg(F.count("*").alias("n"))
    return _run(out.select("user_id", F.col("session_window.start").alias("start"), "n"))


def distinct_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _run(stream(spark, sf_dir).withWatermark("ts", "1 day").dropDuplicatesWithinWatermark(["event_id"]).select("event_id"))


def degrees(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(user_id, events) by a stateful count per user; the last row of a user is its count."""

    def count(key: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        n = (state.get[0] if state.exists else 0) + sum(len(f) for f in frames)
        state.update((n,))
        yield pd.DataFrame({"user_id": [key[0]], "events": [n]})

    out = stream(spark, sf_dir).groupBy("user_id").applyInPandasWithState(count, "user_id long, events long", "n long", "append", "NoTimeout")
    return _run(out).groupBy("user_id").agg(F.max("events").alias("events"))


def versions(edges: DataFrame, at: str, batch: str, answer: Callable[[object], DataFrame], directed: bool = True) -> list[DataFrame]:
    """After each batch of (src, dst) rows, in order of ``batch``, the answer on the graph so far: nothing but edges is kept."""
    out = []
    for r in edges.select(batch).distinct().orderBy(batch).collect():
        seen = edges.filter(F.col(batch) <= F.lit(r[0]))
        out.append(answer(from_edges(seen, directed, name=f"{at}-{r[0]}")))
    return out


def batches(spark: SparkSession, sf_dir: str, files: int) -> DataFrame:
    """(events, users, batches): events that arrive in files, each micro-batch appended to a table of its own version by ``foreachBatch``."""
    name = f"arrived-{uuid.uuid4().hex}"
    source, sink = f"{folder(spark)}/{name}-in", f"{folder(spark)}/{name}-out"
    spark.read.schema(SCHEMA).parquet(f"{sf_dir}/events.parquet").withColumn("part", F.pmod("event_id", F.lit(files))).repartition(files, "part").write.partitionBy("part").parquet(source)

    def append(rows: DataFrame, number: int) -> None:
        # A batch that is run again after a failure writes its own folder again.
        rows.select("event_id", "user_id").write.mode("overwrite").parquet(f"{sink}/version={number}")

    q = spark.readStream.schema(SCHEMA).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(source).writeStream.foreachBatch(append).option("checkpointLocation", f"{sink}-state").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.parquet(sink).agg(F.count("*").alias("events"), F.countDistinct("user_id").alias("users"), F.countDistinct("version").cast("int").alias("batches"))


def late_rows(spark: SparkSession, sf_dir: str, late: str = "1 hour") -> tuple[int, int]:
    """Rows counted, and rows dropped as too late, when the last days arrive first."""
    name = f"late-{uuid.uuid4().hex}"
    source = f"{folder(spark)}/{name}"
    rows = spark.read.schema(SCHEMA).parquet(f"{sf_dir}/events.parquet")
    for newest in (True, False):
        rows.filter(F.col("ts") >= F.lit("2024-01-16").cast("timestamp_ntz") if newest else F.col("ts") < F.lit("2024-01-16").cast("timestamp_ntz")).coalesce(1).write.mode("append").parquet(source)
    found = spark.readStream.schema(SCHEMA).option("maxFilesPerTrigger", 1).parquet(source).withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late)
    path = f"{source}-out"
    q = found.groupBy(F.window("ts", "1 day")).agg(F.count("*").alias("n")).select("n").writeStream.outputMode("append").format("parquet").option("path", path).option("checkpointLocation", f"{path}-state").trigger(availableNow=True).start()
    q.awaitTermination()
    dropped = sum(o.get("numRowsDroppedByWatermark", 0) for p in q.recentProgress for o in p["stateOperators"])
    return int(spark.read.schema("n long").parquet(path).agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]), int(dropped)
