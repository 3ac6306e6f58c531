"""Edges out of an event stream, and graphs of its windows.

Bounds do not survive new edges, so each closed window's graph is solved afresh.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..graph import build_graph, vid
from ..operators.diameter import exact_diameter, solve_groups

EVENTS = "event_id bigint, ts timestamp, user_id bigint, event_type string, value double, props string"


def event_stream(spark: SparkSession, path: str, files: int = 1) -> DataFrame:
    """Events of a folder of Parquet files, some files a trigger."""
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files).parquet(path)


def user_key_edges(events: DataFrame) -> DataFrame:
    """ts, a, b: user to the key in the event's props."""
    key = F.get_json_object("props", "$.k").cast("bigint")
    return events.select("ts", vid("user", "user_id").alias("a"), vid("json_key", key).alias("b")).where("a is not null and b is not null")


def with_watermark(df: DataFrame, delay: str = "10 minutes", column: str = "ts") -> DataFrame:
    return df.withWatermark(column, delay)


def windowed_edges(edges: DataFrame, kind: str = "tumbling", size: str = "1 day", slide: str = "12 hours", gap: str = "30 minutes") -> DataFrame:
    """w_start, w_end, edges, users of each window (session: of each user's session)."""
    if kind == "session":
        keys = [F.session_window("ts", gap).alias("w"), "a"]
    else:
        keys = [(F.window("ts", size, slide) if kind == "sliding" else F.window("ts", size)).alias("w")]
    out = edges.groupBy(*keys).agg(F.count(F.lit(1)).alias("edges"), F.approx_count_distinct("a").alias("users_about"))
    return out.select(F.col("w.start").alias("w_start"), F.col("w.end").alias("w_end"), *(["a"] if kind == "session" else []), "edges", "users_about")


def dedup_edges(edges: DataFrame, delay: str = "1 hour") -> DataFrame:
    """Each edge once within the watermark."""
    return edges.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["a", "b"])


def degree_stream(edges: DataFrame) -> DataFrame:
    """v, events: running counts (update or complete mode)."""
    ends = edges.select(F.explode(F.array("a", "b")).alias("v"))
    return ends.groupBy("v").agg(F.count(F.lit(1)).alias("events"))


def next_event_edges(events: DataFrame) -> DataFrame:
    """a, b, ts: each user's events in a chain, by keeping the last one a user had."""

    def link(key: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        last = state.get[0] if state.exists else None
        rows = pd.concat(list(parts)).sort_values(["ts", "event_id"])
        ids = rows["event_id"].tolist()
        before = [last, *ids[:-1]]
        state.update((ids[-1],))
        pairs = [(a, b, t) for a, b, t in zip(before, ids, rows["ts"], strict=True) if a is not None]
        yield pd.DataFrame(pairs, columns=["a", "b", "ts"]).astype({"a": "int64", "b": "int64", "ts": "datetime64[ns]"})

    return events.select("user_id", "event_id", "ts").groupBy("user_id").applyInPandasWithState(link, "a bigint, b bigint, ts timestamp", "last bigint", "append", GroupStateTimeout.NoTimeout)


def diameter_per_batch(edges: DataFrame, sink: Callable[[int, DataFrame], None], checkpoint: str) -> StreamingQuery:
    """The exact diameter of each micro-batch's graph, handed to ``sink``."""

    def solve(batch: DataFrame, number: int) -> None:
        g = build_graph(batch.select("a", "b"), f"batch-{number}")
        sink(number, exact_diameter(g)[0])
        g.release()

    return edges.writeStream.foreachBatch(solve).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def window_diameters(edges: DataFrame, size: str = "1 day") -> DataFrame:
    """w_start, vertices, edges, diameter (largest of any component) of each window's graph:
    each window a task, so windows must be of a size that a task holds."""
    rows = edges.select(F.window("ts", size).start.alias("w"), "a", "b").where("a <> b")
    both = rows.select("w", F.col("a").alias("src"), F.col("b").alias("dst")).unionAll(rows.select("w", F.col("b"), F.col("a"))).distinct()
    solved = solve_groups(both.select(F.unix_seconds(F.col("w").cast("timestamp")).alias("comp"), "src", "dst"))
    return solved.select(F.timestamp_seconds("comp").alias("w_start"), F.col("size").alias("vertices"), "edges", F.col("diam").alias("diameter"))


def enrich(edges: DataFrame, static: DataFrame, key: str = "a") -> DataFrame:
    """Stream-static join of edges with facts (v, ...) about one end."""
    return edges.join(static.withColumnRenamed("v", key), key, "left")


def meeting_edges(left: DataFrame, right: DataFrame, within: str = "5 minutes") -> DataFrame:
    """Stream-stream interval join: users of two streams that touch the same key within a
    time of each other."""
    l = left.withWatermark("ts", within).select(F.col("ts").alias("lt"), F.col("a").alias("la"), "b")  # noqa: E741
    r = right.withWatermark("ts", within).select(F.col("ts").alias("rt"), F.col("a").alias("ra"), F.col("b").alias("rb"))
    near = (F.col("b") == F.col("rb")) & (F.col("rt") >= F.col("lt")) & (F.col("rt") <= F.col("lt") + F.expr(f"interval {within}"))
    return l.join(r, near).where("la <> ra").select(F.col("la").alias("a"), F.col("ra").alias("b"), "rt")
