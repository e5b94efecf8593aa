"""Graphs of event streams. Each window's release is protected by itself only: several releases of one graph are beyond the model."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from orbitguard.operators.anonymize import k_symmetrize, relabelled
from orbitguard.operators.partition import refine
from orbitguard.sources.graph import Graph, string_key, vid
from orbitguard.sources.io import write_published


def event_stream(spark: SparkSession, path: str, files_per_trigger: int = 1) -> DataFrame:
    """Events from a folder of Parquet files, as they arrive."""
    schema = spark.read.parquet(path).schema
    raw = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def as_edges(events: DataFrame) -> DataFrame:
    """ts, src (user), dst (event type)."""
    return events.select("ts", vid("user_id", "user").alias("src"), vid(string_key(F.col("event_type")), "event_type").alias("dst"))


def windowed_edges(edges: DataFrame, length: str = "1 hour", slide: str | None = None, late: str = "30 minutes") -> DataFrame:
    """window_start, src, dst, n: how often a pair met in each tumbling or sliding window. Later rows than the watermark allows are dropped."""
    at = F.window("ts", length, slide) if slide else F.window("ts", length)
    return edges.withWatermark("ts", late).groupBy(at.alias("w"), "src", "dst").agg(F.count("*").alias("n")).select(F.col("w.start").alias("window_start"), "src", "dst", "n")


def session_edges(edges: DataFrame, gap: str = "10 minutes", late: str = "30 minutes") -> DataFrame:
    """session_start, src, n: how much a user did in each session."""
    return edges.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "src").agg(F.count("*").alias("n")).select(F.col("w.start").alias("session_start"), "src", "n")


def first_seen(edges: DataFrame, late: str = "30 minutes") -> DataFrame:
    """Each pair once within the watermark."""
    return edges.withWatermark("ts", late).dropDuplicatesWithinWatermark(["src", "dst"])


def running_degree(edges: DataFrame, late: str = "30 minutes") -> DataFrame:
    """src, degree: distinct partners so far, whenever they grow. The partners are the state, one set a vertex."""

    def grow(key, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        known = set(state.get[0]) if state.exists else set()
        before = len(known)
        for pdf in batches:
            known.update(pdf["dst"].tolist())
        state.update((sorted(known),))
        if len(known) > before:
            yield pd.DataFrame({"src": [key[0]], "degree": [len(known)]})

    return edges.withWatermark("ts", late).groupBy("src").applyInPandasWithState(grow, "src long, degree long", "known array<long>", "update", "NoTimeout")


def publish_windows(path: str, k: int, seed: str = "publish") -> Callable[[DataFrame, int], None]:
    """For foreachBatch over closed windows (append mode): publishes each window's graph, made k-symmetric, under path/window=...

    A batch that is run again writes the same folders again, so each window is published once.
    """

    def publish(batch: DataFrame, number: int) -> None:
        starts = [r[0] for r in batch.select("window_start").distinct().orderBy("window_start").collect()]  # few windows close at once
        for start in starts:
            g = Graph.of(batch.filter(F.col("window_start") == F.lit(start)).select("src", "dst")).stored()
            cells = refine(g)
            out, named = relabelled(k_symmetrize(g, cells, k), f"{seed}:{start}")
            write_published(f"{path}/window={start:%Y%m%d%H%M}", out, named, g.vertices.count())

    return publish
