"""The hook-and-shortcut framework both main methods descend from, and its conditional half.

Trees are flattened to stars between rounds, so a tree is known by its root. In each round a
root takes the smallest root next to its tree if that is smaller; with unconditional hooking,
a root that neither hooked nor received a hook (all its neighbours then hooked below it)
takes the least new parent of a neighbour.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ccengine.config import CCConfig, CCResult
from ccengine.operators.forest import canonical_labels
from ccengine.operators.graph import Graph
from ccengine.operators.lookup import gather
from ccengine.plans.loop import run_rounds, settle
from ccengine.scratch import drop, stage


def flatten(state: DataFrame, cfg: CCConfig) -> DataFrame:
    """Hop to grandparents until every vertex points at a root; each hop halves the depth."""
    while True:
        up = gather(state, "f", state.select("id", F.col("f").alias("val")), "g", cfg.hot_factor, cfg.dedupe, cfg.max_hot)
        new, seen = settle(up.select("id", F.col("g").alias("f"), (F.col("g") != F.col("f")).alias("m")), cfg, {"moved": F.count_if("m")}, "flat")
        drop(state)
        state = new.select("id", "f")
        state.staged_path = new.staged_path
        if not seen["moved"]:
            return state


def root_edges(edges: DataFrame, state: DataFrame) -> DataFrame:
    """(a, b): roots of trees joined by an edge, both ways, different ones."""
    near = edges.join(state.select(F.col("id").alias("dst"), F.col("f").alias("b")), "dst").join(state.select(F.col("id").alias("src"), F.col("f").alias("a")), "src")
    return near.where("a <> b").select("a", "b").distinct()


def _run(graph: Graph, cfg: CCConfig, unconditional: bool, name: str) -> CCResult:
    edges = stage(graph.edges, "edges")
    start = stage(graph.vertices.select("id", F.col("id").alias("f")), "state")

    def step(state: DataFrame, number: int, trace: list[dict]) -> tuple[DataFrame, dict]:
        pairs = stage(root_edges(edges, state), "pairs")
        wish = pairs.groupBy("a").agg(F.min("b").alias("t")).where("t < a")
        if unconditional:
            wish = stage(wish, "wish")
            touched = wish.select(F.explode(F.array("a", "t")).alias("a")).distinct()
            idle = pairs.join(touched, "a", "left_anti")
            late = idle.join(wish.toDF("b", "p"), "b").where("p < a").groupBy("a").agg(F.min("p").alias("t"))
            wish = wish.unionByName(late)
        joined = state.join(wish.withColumnRenamed("a", "id"), "id", "left").select("id", F.coalesce("t", "f").alias("f"), F.col("t").isNotNull().alias("h"))
        hooked, seen = settle(joined, cfg, {"hooks": F.count_if("h")}, "hooked")
        drop(pairs)
        if not seen["hooks"]:
            return hooked.select("id", "f"), seen
        flat = hooked.select("id", "f")
        flat.staged_path = hooked.staged_path
        return flatten(flat, cfg), seen

    state, trace = run_rounds(name, start, step, lambda s: s["hooks"] == 0, cfg)
    return CCResult(canonical_labels(state), len(trace), trace, state)


def classic_hook(graph: Graph, cfg: CCConfig = CCConfig()) -> CCResult:
    """labels by conditional and unconditional hooking of all trees."""
    return _run(graph, cfg, True, "classic_hook")


def conditional_hook(graph: Graph, cfg: CCConfig = CCConfig()) -> CCResult:
    """labels by conditional hooking alone: fewer steps a round, no logarithmic bound."""
    return _run(graph, cfg, False, "conditional_hook")
