"""Components by hooking on the smallest grandparent in the neighbourhood.

One round is one relational expression over the old state. With n(u) the smallest
grandparent among u's neighbours, the new parent of w is the minimum of its old parent and
grandparent (shortcut), n(w) (aggressive arm) and n(x) of every x whose parent is w
(stochastic arm); then grandparents are looked up again. All writes are minima, so a round
is deterministic, n(u) may be kept from round to round, and at the fixpoint every vertex
points at the smallest id of its component.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ccengine.config import CCConfig, CCResult
from ccengine.operators.graph import Graph
from ccengine.operators.linalg import choose_mxv
from ccengine.operators.lookup import gather
from ccengine.plans.loop import run_rounds, settle, stored_edges
from ccengine.scratch import drop, stage


def initial_state(vertices: DataFrame) -> DataFrame:
    """Every vertex its own parent and grandparent; nothing heard from neighbours yet."""
    me = F.col("id")
    return vertices.select("id", me.alias("f"), me.alias("gf"), F.lit(None).cast("long").alias("fn"), F.lit(True).alias("changed"))


def neighbour_min(edges: DataFrame, state: DataFrame, only_changed: bool) -> DataFrame:
    """(src, m): smallest grandparent next door; with only_changed, among changed neighbours."""
    scope = state.where("changed") if only_changed else state
    return edges.join(scope.select(F.col("id").alias("dst"), "gf"), "dst").groupBy("src").agg(F.min("gf").alias("m"))


def round_plan(edges: DataFrame, state: DataFrame, cfg: CCConfig, push: bool) -> DataFrame:
    """The next state. Exchanges: partial minima by src, candidates by id, one lookup."""
    heard = neighbour_min(edges, state, push)
    cur = state.join(heard, state.id == heard.src, "left").select("id", "f", "gf", F.least("fn", "m").alias("fn"))
    mine = F.least("f", "gf", "fn") if "aggressive" in cfg.hooks else F.least("f", "gf")
    own = F.struct("id", mine.alias("v"), F.col("f").alias("f0"), F.col("gf").alias("g0"), "fn")
    none = F.lit(None).cast("long")
    arms = F.array(own)
    if "stochastic" in cfg.hooks:
        up = F.struct(F.col("f").alias("id"), F.col("fn").alias("v"), none.alias("f0"), none.alias("g0"), none.alias("fn"))
        arms = F.when(F.col("fn") < F.col("f"), F.array(own, up)).otherwise(arms)
    hooked = cur.select(F.inline(arms)).groupBy("id").agg(F.min("v").alias("f"), F.max("f0").alias("f0"), F.max("g0").alias("g0"), F.max("fn").alias("fn"))
    up2 = hooked.select("id", F.col("f").alias("val"))
    new = gather(hooked, "f", up2, "gf", cfg.hot_factor, cfg.dedupe, cfg.max_hot)
    return new.select("id", "f", "gf", "fn", (F.col("gf") != F.col("g0")).alias("changed"), (F.col("f") != F.col("f0")).alias("moved"))


def grand_hook(graph: Graph, cfg: CCConfig = CCConfig()) -> CCResult:
    """labels(id, component = smallest id of the component) by grandparent hooking.

    Empty graphs give empty labels; isolated vertices are their own component.
    """
    edges, cfg, m = stored_edges(graph, cfg)
    start, seen = settle(initial_state(graph.vertices), cfg, {"n": F.count(F.lit(1))})
    n = max(1, seen["n"])
    share = [1.0]

    def step(state: DataFrame, number: int, trace: list[dict]) -> tuple[DataFrame, dict]:
        push = cfg.direction == "push" or cfg.direction == "auto" and choose_mxv(share[0], share[0] * m / n, cfg.push_threshold) == "push"
        plan = round_plan(edges, state, cfg, push and number > 1)
        new, stats = settle(plan, cfg, {"rows": F.count(F.lit(1)), "changed": F.count_if("changed"), "moved": F.count_if("moved")})
        share[0] = stats["changed"] / n
        return new, stats | {"hooks": stats["moved"], "push": push and number > 1}

    key = "changed" if cfg.stop_on == "gf" else "moved"
    state, trace = run_rounds("grand_hook", start, step, lambda s: s[key] == 0, cfg)
    drop(edges)
    return CCResult(state.select("id", F.col("f").alias("component")), len(trace), trace, state)


def unrolled(graph: Graph, rounds: int, cfg: CCConfig = CCConfig()) -> DataFrame:
    """(id, f, gf) after a fixed number of rounds."""
    state = stage(initial_state(graph.vertices), "state")
    for _ in range(rounds):
        state = stage(round_plan(graph.edges, state, cfg, False).drop("moved"), "state")
    return state.select("id", "f", "gf")
