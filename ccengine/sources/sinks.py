"""Writers of labels, traces and graphs."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ccengine.operators.graph import Graph


def write_labels(labels: DataFrame, path: str, mode: str = "errorifexists", format: str = "parquet") -> None:
    """labels(id, component) as files; parquet, orc, csv, json or noop."""
    if format == "noop":
        labels.write.format("noop").mode("overwrite").save()
    else:
        labels.write.format(format).mode(mode).save(path)


def write_trace(spark: SparkSession, trace: list[dict], path: str, mode: str = "overwrite") -> None:
    """Trace rows of a run as JSON lines."""
    from ccengine.functions.metrics import trace_frame

    trace_frame(spark, trace).write.mode(mode).json(path)


def save_graph(graph: Graph, name: str, buckets: int) -> Graph:
    """Store edges bucketed and sorted by dst, vertices by id, so that products need no edge exchange."""
    spark = graph.edges.sparkSession
    graph.edges.write.bucketBy(buckets, "dst").sortBy("dst", "src").mode("overwrite").saveAsTable(f"{name}_edges")
    graph.vertices.write.bucketBy(buckets, "id").sortBy("id").mode("overwrite").saveAsTable(f"{name}_vertices")
    return Graph(spark.table(f"{name}_vertices"), spark.table(f"{name}_edges"))


def write_by_size_class(labels: DataFrame, path: str) -> None:
    """Labels partitioned by the magnitude of their component, for readers that want only large or small ones."""
    sizes = labels.groupBy("component").agg(F.count("*").alias("size"))
    labels.join(sizes, "component").withColumn("size_class", F.floor(F.log10("size")).cast("int")).write.partitionBy("size_class").mode("overwrite").parquet(path)
