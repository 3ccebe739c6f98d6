"""One entry point for all methods."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import replace

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ccengine.config import CCConfig, CCResult
from ccengine.operators.graph import Graph, graph_profile, symmetrize
from ccengine.plans.baselines import alternating_stars, frontier_propagate, hybrid_peel, recursive_sql_cc, serial_union
from ccengine.plans.classic_hook import classic_hook, conditional_hook
from ccengine.plans.grand_hook import grand_hook
from ccengine.plans.star_hook import star_hook

METHODS = {
    "grand_hook": grand_hook, "star_hook": star_hook, "classic_hook": classic_hook, "conditional_hook": conditional_hook,
    "frontier_propagate": frontier_propagate, "hybrid_peel": hybrid_peel, "alternating_stars": alternating_stars,
}


def connected_components(graph: Graph, method: str = "auto", cfg: CCConfig = CCConfig(), local_contraction: bool = False) -> CCResult:
    """labels(id, component = smallest id) by any method.

    auto takes the one-pass grandparent method, except for graphs with so few edges that many
    components are certain (undirected edges under half the vertices), where retiring pays.
    local_contraction first replaces each partition's edges by a spanning forest.
    """
    if method == "auto":
        p = graph_profile(graph).first()
        method = "star_hook" if p.directed_edges < p.vertices else "grand_hook"
    if local_contraction:
        graph = Graph(graph.vertices, symmetrize(spanning_forests(graph.edges)))
    if method == "serial_union":
        return serial_union(graph)
    if method == "recursive_sql":
        return recursive_sql_cc(graph)
    return METHODS[method](graph, cfg)


def spanning_forests(edges: DataFrame, flush: int = 500_000) -> DataFrame:
    """A spanning forest of each partition's edges (at most flush distinct ends held at a time)."""

    def forest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        up: dict[int, int] = {}

        def find(x: int) -> int:
            while up.setdefault(x, x) != x:
                up[x] = up[up[x]]
                x = up[x]
            return x

        for b in batches:
            src, dst = [], []
            for u, v in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                a, c = find(u), find(v)
                if a != c:
                    up[max(a, c)] = min(a, c)
                    src.append(u)
                    dst.append(v)
            if len(up) > flush:
                up.clear()
            yield pa.RecordBatch.from_pydict({"src": pa.array(src, pa.int64()), "dst": pa.array(dst, pa.int64())})

    return edges.where("src < dst").mapInArrow(forest, "src long, dst long")


def run_profile(graph: Graph, method: str, profile: str, cfg: CCConfig = CCConfig()) -> CCResult:
    """The same method under one of the two execution profiles of the session module."""
    from ccengine.session import PROFILES

    spark = graph.edges.sparkSession
    before = {k: spark.conf.get(k) for k in PROFILES[profile]}
    try:
        for k, v in PROFILES[profile].items():
            spark.conf.set(k, v)
        return connected_components(graph, method, cfg)
    finally:
        for k, v in before.items():
            spark.conf.set(k, v)


def with_options(**changes) -> CCConfig:
    """The default settings with some changed."""
    return replace(CCConfig(), **changes)


def count_components(labels: DataFrame) -> DataFrame:
    """One row: components."""
    return labels.agg(F.count_distinct("component").alias("components"))
