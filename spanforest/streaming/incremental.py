"""Forests of growing edge streams, and windowed counts over events."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, functions as F

from spanforest.graph import Graph, canonical_edges
from spanforest.operators.graft import fast_forest
from spanforest.session import new_path

EVENTS = "event_id long, user_id long, ts timestamp_ntz, event_type string, value double, props string"


def stream_events(spark: SparkSession, path: str, files_per_batch: int = 1) -> DataFrame:
    """Events of a folder of Parquet files as a stream, with ``ts`` as a UTC timestamp for watermarks."""
    raw = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_batch).parquet(path)
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def prop_edges(events: DataFrame) -> DataFrame:
    """User 2u joined to property 2k + 1 for each event's JSON ``k``."""
    k = F.get_json_object("props", "$.k").cast("long")
    return events.select((F.col("user_id") * 2).alias("a"), (k * 2 + 1).alias("b"), "event_id", "ts").filter("b is not null")


class IncrementalForest:
    """Insert-only forest: each batch is contracted by the labels so far, its forest edges are appended.

    State is a Parquet folder per batch number, so a batch that is replayed overwrites its own folder and
    reads its predecessor: the sink is idempotent.  Late edges never invalidate an emitted tree edge.
    """

    def __init__(self, spark: SparkSession, path: str | None = None) -> None:
        self.spark, self.path = spark, path or new_path(spark, "incremental")

    def _read(self, kind: str, batch: int) -> DataFrame | None:
        if batch < 0:
            return None
        return self.spark.read.parquet(f"{self.path}/{kind}/{batch}")

    def add(self, edges: DataFrame, batch: int) -> None:
        """``edges(src, dst, eid)`` of one batch; batches are numbered 0, 1, 2, ..."""
        labels = self._read("labels", batch - 1)
        e = edges.select("src", "dst", "eid")
        if labels is None:
            known = e.select(F.col("src").alias("id"), F.col("src").alias("root")).limit(0)
        else:
            known = labels
        a = known.select(F.col("id").alias("src"), F.col("root").alias("ra"))
        b = known.select(F.col("id").alias("dst"), F.col("root").alias("rb"))
        named = e.join(a, "src", "left").join(b, "dst", "left").select(F.coalesce("ra", "src").alias("x"), F.coalesce("rb", "dst").alias("y"), "eid")
        small = canonical_edges(named, "x", "y", "eid")
        fresh = e.select(F.explode(F.array("src", "dst")).alias("id")).distinct().join(known.select("id"), "id", "left_anti")
        vertices = small.select(F.explode(F.array("src", "dst")).alias("id")).unionByName(fresh).distinct()
        r = fast_forest(Graph(vertices, small))
        low = r.labels.groupBy("root").agg(F.min("id").alias("low"))
        moved = r.labels.join(low, "root").select(F.col("id").alias("root"), "low")
        everyone = known.select("id", "root").unionByName(fresh.select("id", F.col("id").alias("root")))
        new = everyone.join(moved, "root", "left").select("id", F.coalesce("low", "root").alias("root"))
        new.write.mode("overwrite").parquet(f"{self.path}/labels/{batch}")
        r.tree.select("eid").withColumn("batch", F.lit(batch)).write.mode("overwrite").parquet(f"{self.path}/tree/{batch}")

    def labels(self, batch: int) -> DataFrame:
        return self._read("labels", batch)

    def tree(self, batches: int) -> DataFrame:
        return self.spark.read.parquet(*[f"{self.path}/tree/{b}" for b in range(batches)])

    def sink(self) -> Callable[[DataFrame, int], None]:
        """For ``writeStream.foreachBatch``: edges of user and property events."""
        return lambda df, batch: self.add(canonical_edges(prop_edges(df), "a", "b", "event_id"), batch)


def daily_edges(events: DataFrame, late: str = "1 hour") -> DataFrame:
    """New user-property edges per day; rows later than ``late`` behind the newest are let go in a stream."""
    e = prop_edges(events).withWatermark("ts", late)
    return e.groupBy(F.window("ts", "1 day")).agg(F.count("*").alias("edges")).select(F.col("window.start").alias("day"), "edges")


def sliding_edges(events: DataFrame, late: str = "1 hour") -> DataFrame:
    e = prop_edges(events).withWatermark("ts", late)
    return e.groupBy(F.window("ts", "2 hours", "1 hour")).agg(F.count("*").alias("edges")).select(F.col("window.start").alias("start"), "edges")


def user_sessions(events: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    e = events.withWatermark("ts", late)
    return e.groupBy("user_id", F.session_window("ts", gap)).agg(F.count("*").alias("events")).select("user_id", F.col("session_window.start").alias("start"), F.col("session_window.end").alias("end"), "events")


def chain_edges(events: DataFrame) -> DataFrame:
    """Each user's consecutive events as edges, with the last event per user as state between batches."""

    def follow(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        last = state.get[0] if state.exists else None
        rows = pd.concat(list(batches)).sort_values(["ts", "event_id"])
        out = []
        for e in rows["event_id"].tolist():
            if last is not None:
                out.append((min(last, e), max(last, e), e))
            last = e
        state.update((last,))
        yield pd.DataFrame(out, columns=["src", "dst", "eid"])

    return events.groupBy("user_id").applyInPandasWithState(follow, "src long, dst long, eid long", "last long", "append", "NoTimeout")


def once(edges: DataFrame, late: str = "1 hour") -> DataFrame:
    """Edges seen once within the watermark."""
    return edges.withWatermark("ts", late).dropDuplicatesWithinWatermark(["a", "b"])


def windowed_components(events: DataFrame) -> DataFrame:
    """Components of each day's edges, day folded into the ids: ``(day, component, n)``."""
    from spanforest.operators.components import component_labels

    e = prop_edges(events).withColumn("day", F.unix_date(F.to_date("ts")).cast("long"))
    span = 1 << 36
    labels = component_labels(e.select((F.col("day") * span + F.col("a")).alias("src"), (F.col("day") * span + F.col("b")).alias("dst")))
    return labels.groupBy(F.expr(f"root div {span}").alias("day"), (F.col("root") % span).alias("component")).agg(F.count("*").alias("n"))
