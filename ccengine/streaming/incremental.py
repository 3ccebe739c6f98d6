"""Component labels that follow a stream of edges."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ccengine.config import CCConfig
from ccengine.operators.graph import graph_from_edges
from ccengine.plans.grand_hook import grand_hook
from ccengine.scratch import new_path, remove


class IncrementalComponents:
    """Labels kept as one table a micro-batch below ``path``; call it from foreachBatch.

    Ends of new edges are mapped to their labels, edges inside a component vanish, the small
    graph of labels is solved, and labels that changed are rewritten. A batch that is replayed
    writes the same version again. Deletions are not supported: a component can't be split
    from its labels, so that needs a full run.
    """

    def __init__(self, spark: SparkSession, path: str | None = None, cfg: CCConfig = CCConfig(), keep: int = 2):
        self.spark, self.cfg, self.keep = spark, cfg, keep
        self.path = path or new_path(spark, "labels")
        self.version = -1
        self.dropped_nulls = 0

    def _at(self, version: int) -> str:
        return f"{self.path}/v={version}"

    def labels(self) -> DataFrame:
        """(id, component) after the last batch."""
        if self.version < 0:
            return self.spark.createDataFrame([], "id long, component long")
        return self.spark.read.schema("id long, component long").parquet(self._at(self.version))

    def __call__(self, batch: DataFrame, batch_id: int) -> None:
        """Merge a batch of edges (src, dst); a null end makes the other a vertex only."""
        if batch_id < self.version:
            return
        base = batch_id - 1 if batch_id == self.version else self.version
        self.version = base
        old = self.labels()
        edges = batch.select(F.col("src").cast("long"), F.col("dst").cast("long"))
        self.dropped_nulls += edges.where("src is null or dst is null").count()
        ends = edges.select(F.explode(F.array("src", "dst")).alias("id")).where("id is not null").distinct()
        every = old.unionByName(ends.join(old, "id", "left_anti").select("id", F.col("id").alias("component")))
        a, b = every.toDF("src", "a"), every.toDF("dst", "b")
        between = edges.join(a, "src").join(b, "dst").where("a <> b").select(F.col("a").alias("src"), F.col("b").alias("dst"))
        merged = grand_hook(graph_from_edges(between), self.cfg).labels.toDF("component", "to")
        new = every.join(merged, "component", "left").select("id", F.coalesce("to", "component").alias("component"))
        new.write.mode("overwrite").parquet(self._at(batch_id))
        self.version = batch_id
        if batch_id >= self.keep:
            remove(self.spark, self._at(batch_id - self.keep))


def follow(edges: DataFrame, sink: IncrementalComponents, checkpoint: str | None = None):
    """Run a streaming edge frame through the sink until its source is used up."""
    spark = edges.sparkSession
    where = checkpoint or new_path(spark, "stream")
    q = edges.writeStream.foreachBatch(sink).option("checkpointLocation", where).trigger(availableNow=True).start()
    q.awaitTermination()
    return sink.labels()


def edges_within(events: DataFrame, key: str, gap: str, delay: str = "1 day") -> DataFrame:
    """Streaming self-join: pairs of one key's events at most gap apart, late rows beyond delay dropped."""
    e = events.withWatermark("ts", delay)
    a, b = e.select(F.col(key).alias("ka"), F.col("ts").alias("ta"), F.col("event_id").alias("src")), e.select(F.col(key).alias("kb"), F.col("ts").alias("tb"), F.col("event_id").alias("dst"))
    return a.join(b, F.expr(f"ka = kb AND tb > ta AND tb <= ta + INTERVAL {gap}")).select("src", "dst")


def dedup_edges(edges: DataFrame, ts: str, delay: str) -> DataFrame:
    """Each edge once within the watermark."""
    return edges.withWatermark(ts, delay).dropDuplicatesWithinWatermark(["src", "dst"])


def previous_event_edges(events: DataFrame) -> DataFrame:
    """Streaming: each event to the last one seen of its user, kept as state per user.

    Rows of a user must arrive in time order across batches; within a batch they are sorted.
    """
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def link(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        rows = pd.concat(list(frames)).sort_values(["ts", "event_id"])
        last = state.get[0] if state.exists else None
        ids = rows.event_id.tolist()
        out = pd.DataFrame({"src": ids, "dst": pd.array([last, *ids[:-1]], dtype="Int64")})
        state.update((int(ids[-1]),))
        yield out

    return events.groupBy("user_id").applyInPandasWithState(link, "src long, dst long", "last long", "append", GroupStateTimeout.NoTimeout)


def session_labels(events: DataFrame, gap: str = "6 hours") -> DataFrame:
    """Batch or streaming: (user_id, start, n) of session windows, which equal the components of session chains."""
    return events.groupBy("user_id", F.session_window("ts", gap)).agg(F.count("*").alias("n")).select("user_id", F.col("session_window.start").alias("start"), "n")


def windowed_components(edges: DataFrame, ts: str, width: str, cfg: CCConfig = CCConfig()) -> DataFrame:
    """(window_start, id, component) of each tumbling window of a batch of timed edges.

    Windows are separate graphs: ids are made distinct by pairing them with their window.
    """
    w = edges.select(F.window(ts, width).start.alias("w"), "src", "dst").where("src is not null and dst is not null")
    pair = lambda c: F.xxhash64("w", c)
    g = graph_from_edges(w.select(pair("src").alias("src"), pair("dst").alias("dst")))
    names = w.select("w", F.explode(F.array("src", "dst")).alias("id")).distinct().withColumn("k", pair("id"))
    lab = grand_hook(g, cfg).labels.toDF("k", "c")
    named = names.join(lab, "k")
    least = named.groupBy("c").agg(F.min("id").alias("component"))
    return named.join(least, "c").select(F.col("w").alias("window_start"), "id", "component")
