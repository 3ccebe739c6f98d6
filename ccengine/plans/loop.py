"""The round driver: one write a round, its statistics observed on that same write."""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import replace
from typing import Any

from pyspark.sql import Column, DataFrame, Observation
from pyspark.sql import functions as F

from ccengine.config import CCConfig, NotConverged
from ccengine.operators.graph import Graph
from ccengine.scratch import drop, free_passing, stage

MAX_BUCKETS = 100_000


def settle(df: DataFrame, cfg: CCConfig, stats: dict[str, Column], name: str = "state") -> tuple[DataFrame, dict[str, Any]]:
    """Store df and return it with the statistics seen while it was written."""
    seen = Observation()
    watched = df.observe(seen, *[c.alias(k) for k, c in stats.items()])
    out = stage(watched, name, "id" if cfg.buckets else None, cfg.buckets or 0)
    free_passing()
    return out, {k: v or 0 for k, v in seen.get.items()}


def stored_edges(graph: Graph, cfg: CCConfig) -> tuple[DataFrame, CCConfig, int]:
    """graph's edges written once, the settings with the number of buckets settled, and how many edges there are.

    With buckets None, edges above bucket_rows are written again in buckets by dst, so many that
    each holds at most about bucket_rows and every core has one (a bucket is read by one task),
    and the states will be bucketed alike: then no round moves them.
    """
    buckets = cfg.buckets or 0
    edges, seen = settle(graph.edges, replace(cfg, buckets=0), {"m": F.count(F.lit(1))}, "edges")
    if cfg.buckets is None and seen["m"] > cfg.bucket_rows:
        buckets = min(MAX_BUCKETS, max(-(-seen["m"] // cfg.bucket_rows), edges.sparkSession.sparkContext.defaultParallelism))
    if buckets:
        plain, edges = edges, stage(edges, "edges", "dst", buckets)
        drop(plain)
    return edges, replace(cfg, buckets=buckets), seen["m"]


def run_rounds(method: str, state: DataFrame, step: Callable[[DataFrame, int, list[dict]], tuple[DataFrame, dict[str, Any]]], done: Callable[[dict[str, Any]], bool], cfg: CCConfig) -> tuple[DataFrame, list[dict[str, Any]]]:
    """Apply step to the state until done(stats). Each state is stored by the step itself; the
    state before the last is dropped as soon as its successor exists."""
    trace: list[dict[str, Any]] = []
    while len(trace) < cfg.max_rounds:
        began = time.time()
        new, stats = step(state, len(trace) + 1, trace)
        trace.append({"round": len(trace) + 1, **stats, "ms": int(1000 * (time.time() - began))})
        drop(state)
        state = new
        if done(stats):
            return state, trace
    raise NotConverged(method, trace)
