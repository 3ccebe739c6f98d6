"""Headline queries, timed: prints one JSON line.

BENCH_SF_DIR  tables (default /root/testdata/sf0.1)
BENCH_CPUS    cores (default 8)
BENCH_ONLY    names of headline queries, comma-separated (default all)
--experiments also prints the experiment tables E1-E10 to stderr (strong scaling, profiles, method ratios,
              growth, converged shares, owner skew, step breakdown, rounds, exchange volumes and memory,
              the component step inside clustering)
"""

from __future__ import annotations

import json
import os
import subprocess
import sys
import time

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")

HEADLINE = {
    "grand_hook_order_part_q41": ("grand_hook", "order_part_q41"), "star_hook_order_part_q41": ("star_hook", "order_part_q41"),
    "grand_hook_order_part": ("grand_hook", "order_part"), "star_hook_order_part": ("star_hook", "order_part"),
    "grand_hook_event_session_6h": ("grand_hook", "event_session_6h"), "star_hook_event_session_6h": ("star_hook", "event_session_6h"),
    "frontier_order_part_q41": ("frontier_propagate", "order_part_q41"), "hybrid_order_part_q41": ("hybrid_peel", "order_part_q41"),
    "classic_order_part_q41": ("classic_hook", "order_part_q41"), "grand_hook_event_path": ("grand_hook", "event_path"),
    "grand_hook_customer_block": ("grand_hook", "customer_block"), "grand_hook_copurchase": ("grand_hook", "copurchase"),
}


def session(cpus: str) -> SparkSession:
    """Local session of a number of cores."""
    conf = {"spark.master": f"local[{cpus}]", "spark.sql.shuffle.partitions": cpus, "spark.driver.memory": "12g", "spark.ui.enabled": "false", "spark.sql.session.timeZone": "UTC", "spark.ui.showConsoleProgress": "false"}
    s = SparkSession.builder.config(map=conf).getOrCreate()
    s.sparkContext.setLogLevel("ERROR")
    return s


def timed(f) -> tuple[float, object]:
    """Seconds of f() and what it returned."""
    t = time.time()
    out = f()
    return round(time.time() - t, 3), out


def solve(spark: SparkSession, method: str, graph: str):
    """Labels of a graph, forced."""
    from ccengine.graphs.builders import GRAPHS
    from ccengine.plans.facade import connected_components

    r = connected_components(GRAPHS[graph](spark, SF), method)
    r.labels.write.format("noop").mode("overwrite").save()
    return r


def scaling(names: list[str]) -> dict:
    """E1 and E4: seconds of headline queries by cores (and speed-up over one), and by scale factor; each in a process of its own."""

    def run(**env: str) -> dict[str, float]:
        done = subprocess.run([sys.executable, __file__], env={**os.environ, "BENCH_ONLY": ",".join(names), **env}, capture_output=True, text=True, check=True)
        return json.loads(done.stdout.strip().splitlines()[-1])["queries"]

    cores = {c: run(BENCH_CPUS=str(c)) for c in (1, 2, 4, 8)}
    speedup = {c: {q: round(cores[1][q] / s, 2) for q, s in t.items()} for c, t in cores.items()}
    folder = os.path.dirname(SF.rstrip("/"))
    return {"E1_seconds_by_cores": cores, "E1_speedup": speedup, "E4_seconds_by_scale": {sf: run(BENCH_SF_DIR=f"{folder}/{sf}") for sf in ("sf0.001", "sf0.01", "sf0.1")}}


def cluster_step(spark: SparkSession) -> dict:
    """E9: the component step on a Markov clustering's limit matrix, by a serial union-find and by the methods."""
    from ccengine import clustering as mcl
    from ccengine.operators.graph import graph_from_edges
    from ccengine.plans.facade import connected_components
    from ccengine.queries import weighted

    v, w = weighted(spark, SF)
    kept = {}

    def keep(graph, cfg):
        kept["graph"] = graph
        return connected_components(graph, "grand_hook", cfg)

    sec, (labels, trace) = timed(lambda: mcl.markov_cluster(v, w, threshold=1e-3, cc=keep))
    g = graph_from_edges(kept["graph"].edges, v)
    steps = {m: timed(lambda m=m: connected_components(g, m).labels.write.format("noop").mode("overwrite").save())[0] for m in ("serial_union", "grand_hook", "star_hook")}
    return {"clustering_sec": sec, "rounds": len(trace), "clusters": labels.select("component").distinct().count(), "component_step_sec": steps}


def experiments(spark: SparkSession) -> dict:
    """The experiments' tables at this scale; see README for what each should show."""
    from ccengine.functions import metrics
    from ccengine.graphs.builders import GRAPHS
    from ccengine.operators.graph import graph_profile
    from ccengine.operators.lookup import requests_per_owner
    from ccengine.plans.facade import run_profile
    from ccengine.plans.grand_hook import initial_state, neighbour_min, unrolled

    out: dict = {}
    sparse = "order_part_q41"
    out["E2_profiles"] = {p: {m: timed(lambda m=m, p=p: run_profile(GRAPHS[sparse](spark, SF), m, p).labels.count())[0] for m in ("grand_hook", "star_hook")} for p in ("single", "distributed")}
    out["E9_cluster_step"] = cluster_step(spark)
    out["C14_C15_volume"] = {m: metrics.volume_total(metrics.run_volume(spark, lambda m=m: solve(spark, m, sparse))[1]) for m in ("grand_hook", "star_hook", "classic_hook", "frontier_propagate", "hybrid_peel")}
    g = GRAPHS[sparse](spark, SF)
    out["C15_product_exchanges"] = metrics.exchange_volume(neighbour_min(g.edges, initial_state(g.vertices), False))
    rows = {}
    for g in (sparse, "order_part", "event_session_6h", "customer_block", "copurchase"):
        profile = graph_profile(GRAPHS[g](spark, SF)).first().asDict()
        rows[g] = {"profile": profile}
        for m in ("grand_hook", "star_hook", "frontier_propagate", "hybrid_peel", "classic_hook", "conditional_hook"):
            sec, r = timed(lambda m=m, g=g: solve(spark, m, g))
            rows[g][m] = {"sec": sec, "rounds": r.rounds, "sec_a_round": round(sec / max(1, r.rounds), 3)}
            if m == "star_hook":
                rows[g]["converged_pct"] = [round(t["converged_pct"], 1) for t in r.trace]
                rows[g]["steps"] = [x.asDict() for x in metrics.step_breakdown(r.trace, spark).collect()]
                rows[g]["scopes"] = [x.asDict() for x in metrics.scope_counts(r.trace, spark).collect()]
    out["E3_E5_E7_E8_E10_methods"] = rows
    skew = {}
    for k in (1, 3, 5):
        state = unrolled(GRAPHS[sparse](spark, SF), k)
        n = state.agg(F.max("id") + 1).first()[0]
        skew[k] = {kind: [x.requests for x in requests_per_owner(state, "f", n, 16, kind).orderBy("owner").collect()] for kind in ("block", "cyclic", "hash")}
    out["E6_owner_requests"] = skew
    return out


def main(args: list[str]) -> None:
    spark = session(CPUS)
    solve(spark, "grand_hook", "order_customer")  # starts the engine
    only = [x for x in os.environ.get("BENCH_ONLY", "").split(",") if x] or list(HEADLINE)
    queries = {name: timed(lambda m=m, g=g: solve(spark, m, g))[0] for name, (m, g) in HEADLINE.items() if name in only}
    if "--experiments" in args:
        print(json.dumps(experiments(spark) | scaling(["grand_hook_order_part", "star_hook_order_part", "frontier_order_part_q41"]), indent=1), file=sys.stderr)
    print(json.dumps({"metric": "headline_components_total", "value": round(sum(queries.values()), 3), "unit": "sec", "queries": queries, "sf": SF}))


if __name__ == "__main__":
    main(sys.argv[1:])
