"""Graphs as two tables, and what a user does with them before and after labelling."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Graph:
    """vertices(id bigint), a superset of all ends; edges(src, dst) both ways, distinct, loop-free."""

    vertices: DataFrame
    edges: DataFrame


def drop_loops(edges: DataFrame) -> DataFrame:
    """Edges whose ends differ; null ends go too."""
    return edges.where("src <> dst")


def orient(edges: DataFrame) -> DataFrame:
    """Each undirected edge once, smaller end first."""
    return drop_loops(edges).select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst")).distinct()


def symmetrize(edges: DataFrame) -> DataFrame:
    """Both directions of every edge, distinct and loop-free; the distinct runs on the oriented half."""
    both = F.explode(F.array(F.struct(F.col("src"), F.col("dst")), F.struct(F.col("dst").alias("src"), F.col("src").alias("dst"))))
    return orient(edges).select(both.alias("e")).select("e.src", "e.dst")


distinct_edges = orient


def graph_from_edges(edges: DataFrame, vertices: DataFrame | None = None) -> Graph:
    """Graph of integer edges (columns src, dst). Null ends drop the edge but a known end stays as vertex."""
    edges = edges.select(F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst"))
    ends = edges.select(F.explode(F.array("src", "dst")).alias("id"))
    if vertices is not None:
        ends = ends.unionByName(vertices.select(F.col(vertices.columns[0]).cast("long").alias("id")))
    return Graph(ends.where("id is not null").distinct(), symmetrize(edges))


def graph_from_adjacency(df: DataFrame, id_col: str = "id", nbrs: str = "nbrs") -> Graph:
    """Graph of rows (id, array of neighbours); empty arrays give isolated vertices."""
    return graph_from_edges(df.select(F.col(id_col).alias("src"), F.explode(nbrs).alias("dst")), df.select(id_col))


def validate_graph(edges: DataFrame) -> dict[str, int]:
    """Counts of rows, null ends and loops, in one pass. Raises on missing or non-integer columns."""
    kinds = dict(edges.dtypes)
    if kinds.get("src") not in ("int", "bigint") or kinds.get("dst") not in ("int", "bigint"):
        raise TypeError(f"edges need integer columns src and dst, not {kinds}")
    row = edges.agg(F.count("*").alias("rows"), F.count_if(F.col("src").isNull() | F.col("dst").isNull()).alias("nulls"), F.count_if(F.col("src") == F.col("dst")).alias("loops")).first()
    return row.asDict()


def assign_vertex_ids(keys: DataFrame, key: str, buckets: int = 64) -> DataFrame:
    """Dictionary (key, id) with dense ids from 0 for keys of any type, the same on every run.

    Keys are dealt to hash buckets; a key's id is its bucket's offset plus its rank there, so
    no task sorts all keys. Only the bucket sizes (``buckets`` numbers) are summed in one place.
    """
    b = F.pmod(F.xxhash64(key), F.lit(buckets)).alias("bucket")
    distinct = keys.select(key).where(F.col(key).isNotNull()).distinct().select(key, b)
    sizes = distinct.groupBy("bucket").agg(F.count("*").alias("n"))
    before = Window.orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    starts = sizes.select("bucket", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("start"))
    ranked = distinct.withColumn("r", F.row_number().over(Window.partitionBy("bucket").orderBy(key)))
    return ranked.join(F.broadcast(starts), "bucket").select(key, (F.col("start") + F.col("r") - 1).alias("id"))


def permute_ids(graph: Graph, seed: int = 7) -> tuple[Graph, DataFrame]:
    """Graph under a seeded random bijection of 64-bit ids, and the map (id, new_id).

    xxhash64 of one long is a bijection for a fixed seed only in its last mixing steps, so
    the map is checked: two ids on one hash raise an error.
    """
    new = F.xxhash64(F.lit(seed), "id")
    mapping = graph.vertices.select("id", new.alias("new_id"))
    n, d = mapping.agg(F.count("*"), F.count_distinct("new_id")).first()
    if n != d:
        raise ValueError(f"{n - d} ids collide under seed {seed}; take another seed")
    hashed = lambda c: F.xxhash64(F.lit(seed), c).alias(c)
    return Graph(mapping.select(F.col("new_id").alias("id")), graph.edges.select(hashed("src"), hashed("dst"))), mapping


def induced(graph: Graph, keep: DataFrame) -> Graph:
    """Subgraph on the ids of keep(id)."""
    k = keep.select("id").distinct()
    e = graph.edges.join(k.withColumnRenamed("id", "src"), "src", "left_semi").join(k.withColumnRenamed("id", "dst"), "dst", "left_semi")
    return Graph(graph.vertices.join(k, "id", "left_semi"), e.select("src", "dst"))


def degrees(graph: Graph) -> DataFrame:
    """(id, degree) of every vertex, isolated ones with 0."""
    d = graph.edges.groupBy(F.col("src").alias("id")).agg(F.count("*").alias("degree"))
    return graph.vertices.join(d, "id", "left").select("id", F.coalesce("degree", F.lit(0)).cast("long").alias("degree"))


def contract(graph: Graph, labels: DataFrame) -> Graph:
    """Quotient graph: vertices are the labels, edges run between different ones."""
    lab = labels.select("id", "component")
    e = (graph.edges.where("src < dst").join(lab.toDF("src", "a"), "src").join(lab.toDF("dst", "b"), "dst").select(F.col("a").alias("src"), F.col("b").alias("dst")))
    return Graph(lab.select(F.col("component").alias("id")).distinct(), symmetrize(e))


def graph_profile(graph: Graph) -> DataFrame:
    """One row: vertices, directed_edges, avg_degree (directed edges a vertex), max_degree."""
    return degrees(graph).agg(
        F.count("*").alias("vertices"), F.coalesce(F.sum("degree"), F.lit(0)).alias("directed_edges"),
        F.round(F.avg("degree"), 6).alias("avg_degree"), F.max("degree").alias("max_degree"),
    )


def component_subgraphs(graph: Graph, labels: DataFrame) -> DataFrame:
    """Edges with the component they belong to, laid out by component: independent subproblems."""
    e = graph.edges.where("src < dst").join(labels.toDF("src", "component"), "src")
    return e.select("component", "src", "dst")


def component_sizes(labels: DataFrame) -> DataFrame:
    """(component, size)."""
    return labels.groupBy("component").agg(F.count("*").alias("size"))


def subgraph_counts(graph: Graph, labels: DataFrame) -> DataFrame:
    """(component, vertices, edges) of every subproblem."""
    e = component_subgraphs(graph, labels).groupBy("component").agg(F.count("*").alias("e"))
    return component_sizes(labels).join(e, "component", "left").select("component", F.col("size").alias("vertices"), F.coalesce("e", F.lit(0)).cast("long").alias("edges"))


def top_components(labels: DataFrame, k: int) -> DataFrame:
    """The k largest components, ties to the smaller label."""
    return component_sizes(labels).orderBy(F.desc("size"), "component").limit(k)


def component_stats(labels: DataFrame) -> DataFrame:
    """One row: vertices, components, largest, giant_share."""
    s = component_sizes(labels).agg(F.sum("size").alias("vertices"), F.count("*").alias("components"), F.max("size").alias("largest"))
    return s.select("vertices", "components", "largest", F.round(F.col("largest") / F.col("vertices"), 6).alias("giant_share"))
