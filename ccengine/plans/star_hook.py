"""Components by hooking whole stars, retiring those that are finished.

A round: stars hook on smaller neighbour parents (conditional); what is still a star hooks
on a neighbouring tree that is none (unconditional); what is a star even then is a complete
component and leaves the computation; the rest hops to grandparents. The first round needs
a guard, because one-vertex stars hooked on a root leave a star behind that is not finished:
with ``monotone`` only vertices that did not hook conditionally hook in its second step, and
only on parents of neighbours that did; with ``strict`` retirement waits until round 3.
"""

from __future__ import annotations

import time

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ccengine.config import CCConfig, CCResult
from ccengine.operators.forest import canonical_labels, shortcut_step, star_check
from ccengine.operators.graph import Graph
from ccengine.plans.loop import run_rounds, settle, stored_edges
from ccengine.scratch import drop, stage


def initial_state(vertices: DataFrame) -> DataFrame:
    """Everyone a star of one, active."""
    return vertices.select("id", F.col("id").alias("f"), F.lit(True).alias("star"), F.lit(True).alias("active"), F.lit(False).alias("hooked"), F.lit(0).alias("retired_round"))


def _tie(tie: str) -> Column:
    return {"min": F.min, "max": F.max, "any": F.any_value}[tie]("t")


def _hook_roots(state: DataFrame, wishes: DataFrame) -> DataFrame:
    """state with f replaced where wishes(root, t) has a row for the id."""
    return (state.join(wishes.withColumnRenamed("root", "id"), "id", "left")
            .withColumn("hooked", F.col("hooked") | F.col("t").isNotNull())
            .withColumn("f", F.coalesce("t", "f")).drop("t"))


def conditional_hook_step(state: DataFrame, edges: DataFrame, cfg: CCConfig = CCConfig(), star_share: float = 0.0) -> DataFrame:
    """Each active star's root takes the least parent next to the star if that is smaller.

    The mask of the product is the stars. With mask_mode auto it goes before the product,
    unless star_share says that most vertices are stars and it would hardly drop an edge.
    """
    stars = state.where("star and active").select(F.col("id").alias("src"), F.col("f").alias("root"))
    near = state.select(F.col("id").alias("dst"), F.col("f").alias("t"))
    if cfg.mask_mode == "post" or cfg.mask_mode == "auto" and star_share > 0.5:
        least = edges.join(near, "dst").groupBy("src").agg(F.min("t").alias("t")).join(stars, "src")
    else:
        scope = edges.join(stars.select("src"), "src", "left_semi")
        least = scope.join(near, "dst").groupBy("src").agg(F.min("t").alias("t")).join(stars, "src")
    return _hook_roots(state, least.where("t < root").groupBy("root").agg(F.min("t").alias("t")))


def unconditional_hook_step(state: DataFrame, edges: DataFrame, cfg: CCConfig = CCConfig(), first: bool = False, few_sources: bool = False) -> DataFrame:
    """Remaining stars hook on parents of neighbours in trees that are not stars.

    With few_sources the edges are narrowed by the sources before the targets (the sparse
    product), else the other way round. In a guarded first round, sources are vertices that did not hook conditionally, targets
    the parents of neighbours that did, other than the source itself.
    """
    guarded = first and cfg.first_round == "monotone"
    if guarded:
        sources, targets = "active and not hooked", "active and hooked"
    else:
        sources = "active and star"
        targets = "active and not star" if cfg.lemma2 else "active"
    src = state.where(sources).select(F.col("id").alias("src"), F.col("f").alias("root"))
    dst = state.where(targets).select(F.col("id").alias("dst"), F.col("f").alias("t"))
    pairs = edges.join(src, "src").join(dst, "dst") if few_sources else edges.join(dst, "dst").join(src, "src")
    if guarded:
        pairs = pairs.where("t < root and root = src")
    else:  # no edge joins two stars after conditional hooking from round 2 on, so the lemma2 filter only narrows the scan
        pairs = pairs.where("t <> root")
    return _hook_roots(state, pairs.groupBy("root").agg(_tie(cfg.tie).alias("t")))


def retire_converged(state: DataFrame, number: int, cfg: CCConfig) -> DataFrame:
    """Stars left after the unconditional step are complete and become inactive."""
    earliest = 3 if cfg.first_round == "strict" else 2
    if not cfg.use_sparsity or cfg.first_round == "dense" or number < earliest:
        return state
    gone = F.col("active") & F.col("star")
    return state.withColumn("retired_round", F.when(gone, number).otherwise(F.col("retired_round"))).withColumn("active", F.col("active") & ~F.col("star"))


def prune_edges(edges: DataFrame, state: DataFrame) -> DataFrame:
    """Edges that still have an active end (an edge never joins a retired and an active vertex)."""
    return edges.join(state.where("active").select(F.col("id").alias("src")), "src", "left_semi")


def _checked(state: DataFrame, cfg: CCConfig) -> DataFrame:
    """Star flags and grandparents of the active part; retired rows stay stars and are not looked at again."""
    live = star_check(state.where("active"), hot_factor=cfg.hot_factor, dedupe=cfg.dedupe, max_hot=cfg.max_hot)
    return live.select("id", "f", "gf", "star", "active", "hooked", "retired_round")


def _hopped(live: DataFrame, cfg: CCConfig) -> tuple[DataFrame, dict]:
    """Every vertex hops to its grandparent gf; star flags, the grandparents above, and the statistics."""
    moved = live.withColumn("moved", F.col("gf") != F.col("f")).withColumn("f", F.col("gf"))
    flagged = star_check(moved, hot_factor=cfg.hot_factor, dedupe=cfg.dedupe, max_hot=cfg.max_hot)
    new = flagged.select("id", "f", "gf", "star", "active", "hooked", "retired_round", "moved")
    return settle(new, cfg, {"active": F.count(F.lit(1)), "moved": F.count_if("moved"), "nonstars": F.count_if(~F.col("star"))})


def star_hook(graph: Graph, cfg: CCConfig = CCConfig()) -> CCResult:
    """labels(id, component = smallest id) by star hooking; finished components leave each round.

    A round writes three times: after conditional hooking, after unconditional hooking (whose
    star check also gives the grandparents that the shortcut hops to), and after the shortcut.
    Where the round before left no star it writes once, since only the shortcut can change a row.
    """
    edges, cfg, _ = stored_edges(graph, cfg)
    count = {"active_in": F.count(F.lit(1))}
    start, seen = settle(initial_state(graph.vertices), cfg, count)
    n = max(1, seen["active_in"])
    finished: list[DataFrame] = []
    live_edges, whole = [edges], [n]  # edges, and how many vertices they are of

    def step(state: DataFrame, number: int, trace: list[dict]) -> tuple[DataFrame, dict]:
        clock = [time.time()]

        def lap() -> int:
            clock.append(time.time())
            return int(1000 * (clock[-1] - clock[-2]))

        active = trace_active(trace, n)
        if trace and trace[-1]["nonstars"] == active:  # no star, so no hook: only the shortcut has work
            new, s3 = _hopped(state.withColumn("hooked", F.lit(False)), cfg)
            s1 = s2 = {"cond_hooks": 0, "hooked": 0, "cond_scope": active, "uncond_scope": active}
            ms_cond = ms_uncond = uncond_hooks = 0
            ms_shortcut = lap()
        else:
            stars = 1.0 - trace[-1]["nonstars"] / max(1, active) if trace else 1.0
            hooked = conditional_hook_step(state.withColumn("hooked", F.lit(False)), live_edges[0], cfg, stars)
            cond, s1 = settle(_checked(hooked, cfg).drop("gf"), cfg, {"cond_hooks": F.count_if("hooked"), "cond_scope": F.count_if(~F.col("star"))}, "cond")
            ms_cond = lap()
            first = number == 1
            sources = active - (s1["cond_hooks"] if first else s1["cond_scope"])
            plan = unconditional_hook_step(cond.withColumn("hooked", F.col("hooked") if first else F.lit(False)), live_edges[0], cfg, first, 2 * sources < active)
            uncond, s2 = settle(_checked(plan, cfg), cfg, {"hooked": F.count_if("hooked"), "uncond_scope": F.count_if(~F.col("star"))}, "uncond")
            ms_uncond = lap()
            out = retire_converged(uncond, number, cfg)
            new, s3 = _hopped(out.where("active"), cfg)
            ms_shortcut = lap()
            uncond_hooks = s2["hooked"] - (s1["cond_hooks"] if first else 0)
            drop(cond)
            if s3["active"] < active:
                finished.append(out.where("not active").select("id", "f", "retired_round"))  # read again only for the forest
            else:
                drop(uncond)
        stats = {"active": s3["active"], "cond_hooks": s1["cond_hooks"], "uncond_hooks": uncond_hooks, "moved": s3["moved"], "nonstars": s3["nonstars"], "scope_conditional": s1["cond_scope"], "scope_unconditional": s2["uncond_scope"], "converged_pct": 100.0 * (n - s3["active"]) / n, "ms_conditional": ms_cond, "ms_unconditional": ms_uncond, "ms_shortcut": ms_shortcut}
        if cfg.prune_every and number % cfg.prune_every == 0 and s3["active"] < min(0.75 * n, whole[0]) and s3["active"]:
            pruned = stage(prune_edges(live_edges[0], new), "edges", "dst" if cfg.buckets else None, cfg.buckets)
            drop(live_edges[0])
            live_edges[0], whole[0] = pruned, s3["active"]
        return new, stats

    def over(s: dict) -> bool:
        return s["active"] == 0 or s["cond_hooks"] == s["uncond_hooks"] == s["moved"] == s["nonstars"] == 0

    state, trace = run_rounds("star_hook", start, step, over, cfg)
    forest = state.select("id", "f", "retired_round")
    for part in finished:
        forest = forest.unionByName(part)
    forest = stage(forest, "forest")
    drop(live_edges[0])
    trace[-1]["converged_pct"] = 100.0
    return CCResult(canonical_labels(forest), len(trace), trace, forest)


def trace_active(trace: list[dict], n: int) -> int:
    """Active vertices before this round."""
    return trace[-1]["active"] if trace else n


__all__ = ["conditional_hook_step", "initial_state", "prune_edges", "retire_converged", "shortcut_step", "star_hook", "unconditional_hook_step"]
