"""What the two methods are compared with."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ccengine.config import CCConfig, CCResult, NotConverged
from ccengine.operators.graph import Graph, degrees
from ccengine.operators.linalg import choose_mxv
from ccengine.plans.classic_hook import conditional_hook
from ccengine.plans.loop import run_rounds, settle, stored_edges
from ccengine.scratch import drop, stage

NO_ROUNDS = CCConfig(max_rounds=20_000)


def frontier_propagate(graph: Graph, cfg: CCConfig = CCConfig()) -> CCResult:
    """Smallest-label propagation. push sends only labels that changed in the last round, pull
    all of them, auto by the changed share. Rounds follow the diameter."""
    edges, cfg, m = stored_edges(graph, cfg)
    start, seen = settle(graph.vertices.select("id", F.col("id").alias("f"), F.lit(True).alias("changed")), cfg, {"n": F.count(F.lit(1))})
    n = max(1, seen["n"])

    def step(state: DataFrame, number: int, trace: list[dict]) -> tuple[DataFrame, dict]:
        share = trace[-1]["changed"] / n if trace else 1.0
        push = cfg.direction == "push" or cfg.direction == "auto" and choose_mxv(share, share * m / n, cfg.push_threshold) == "push"
        scope = state.where("changed") if push else state
        heard = edges.join(scope.select(F.col("id").alias("dst"), F.col("f").alias("v")), "dst").groupBy(F.col("src").alias("id")).agg(F.min("v").alias("m"))
        new = state.join(heard, "id", "left").select("id", F.least("f", "m").alias("f"), F.coalesce(F.col("m") < F.col("f"), F.lit(False)).alias("changed"))
        return settle(new, cfg, {"changed": F.count_if("changed")})

    state, trace = run_rounds("frontier_propagate", start, step, lambda s: s["changed"] == 0, cfg)
    return CCResult(state.select("id", F.col("f").alias("component")), len(trace), trace, state)


def peel(graph: Graph, cfg: CCConfig) -> tuple[DataFrame, int]:
    """(id) reached by breadth-first search from the vertex of the highest degree, and the levels."""
    seed = degrees(graph).orderBy(F.desc("degree"), "id").limit(1).select("id")
    reached = stage(seed.select("id", F.lit(True).alias("new")), "bfs")
    for level in range(1, cfg.max_rounds + 1):
        hop = graph.edges.join(reached.where("new").select(F.col("id").alias("src")), "src").select(F.col("dst").alias("id")).distinct()
        fresh = hop.join(reached, "id", "left_anti").select("id", F.lit(True).alias("new"))
        reached, seen = settle(reached.select("id", F.lit(False).alias("new")).unionByName(fresh), cfg, {"fresh": F.count_if("new")}, "bfs")
        if not seen["fresh"]:
            break
    return reached.select("id"), level


def hybrid_peel(graph: Graph, cfg: CCConfig = CCConfig(), peel_first: bool | str = "auto") -> CCResult:
    """Search out the giant component first, then hook and shortcut on the rest.

    auto peels if the highest degree exceeds 10 times the mean (a sign of one giant). The
    inner design of the compared system is not public in our source; this is the hybrid known
    from the literature.
    """
    edges = stage(graph.edges, "edges")
    g = Graph(graph.vertices, edges)
    if peel_first == "auto":
        top = degrees(g).agg(F.max("degree").alias("m"), F.avg("degree").alias("a")).first()
        peel_first = bool(top.m and top.m > 10 * top.a)
    if not peel_first:
        return conditional_hook(g, cfg)
    giant, levels = peel(g, cfg)
    giant = stage(giant, "giant")
    least = giant.agg(F.min("id").alias("component"))
    rest = Graph(g.vertices.join(giant, "id", "left_anti"), edges.join(giant.withColumnRenamed("id", "src"), "src", "left_anti"))
    others = conditional_hook(rest, cfg)
    labels = others.labels.unionByName(giant.crossJoin(F.broadcast(least)))  # least is one row
    return CCResult(labels, levels + others.rounds, others.trace)


def serial_union(graph: Graph, max_serial_edges: int = 2_000_000) -> CCResult:
    """Union-find in one task, the optimal serial algorithm. Refuses graphs above max_serial_edges."""
    m = graph.edges.count() // 2 + graph.vertices.count()
    if m > max_serial_edges:
        raise ValueError(f"{m} rows are more than max_serial_edges = {max_serial_edges}")

    def union(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        up: dict[int, int] = {}

        def find(x: int) -> int:
            while up.setdefault(x, x) != x:
                up[x] = up[up[x]]
                x = up[x]
            return x

        for b in batches:
            for u, v in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                a, c = find(u), find(v)
                if a != c:
                    up[max(a, c)] = min(a, c)
        ids = list(up)
        yield pa.RecordBatch.from_pydict({"id": pa.array(ids, pa.int64()), "component": pa.array([find(x) for x in ids], pa.int64())})

    rows = graph.edges.where("src < dst").unionByName(graph.vertices.select(F.col("id").alias("src"), F.col("id").alias("dst")))
    return CCResult(rows.coalesce(1).mapInArrow(union, "id long, component long"), 1)


def alternating_stars(graph: Graph, cfg: CCConfig = CCConfig()) -> CCResult:
    """Alternate two rewirings of the edge set until it is a set of stars: every vertex's larger
    neighbours move to its least neighbour, then its smaller ones do."""
    start = stage(graph.edges.where("src > dst"), "pairs")

    def rewire(pairs: DataFrame, large: bool) -> DataFrame:
        both = pairs if not large else pairs.unionByName(pairs.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
        least = both.groupBy("src").agg(F.min("dst").alias("m")).select("src", F.least("src", "m").alias("m"))
        joined = both.join(least, "src")
        if large:
            out = joined.where("dst > src").select(F.col("dst").alias("src"), F.col("m").alias("dst"))
        else:
            out = joined.select(F.inline(F.array(F.struct(F.col("src"), F.col("m").alias("dst")), F.struct(F.col("dst").alias("src"), F.col("m").alias("dst")))))
        return out.where("src <> dst").distinct()

    def step(pairs: DataFrame, number: int, trace: list[dict]) -> tuple[DataFrame, dict]:
        new = stage(rewire(rewire(pairs, True), False), "pairs")
        gone = pairs.exceptAll(new).limit(1).count()
        return new, {"changed": gone + new.exceptAll(pairs).limit(1).count()}

    pairs, trace = run_rounds("alternating_stars", start, step, lambda s: s["changed"] == 0, cfg)
    own = pairs.groupBy(F.col("src").alias("id")).agg(F.min("dst").alias("c"))
    labels = graph.vertices.join(own, "id", "left").select("id", F.coalesce("c", "id").alias("component"))
    return CCResult(labels, len(trace), trace)


#: Levels of one recursion where recursive_sql_cc has no depth given (Spark ends a recursion at 100), and of how many vertices one starts a tree of its own there.
LEVELS, CUT = 48, 8


def recursive_sql_cc(graph: Graph, max_depth: int | None = 6, max_rounds: int = 100) -> CCResult:
    """Labels by Spark's recursive SQL, one recursion a round, each on what the one before has contracted.

    Every vertex with a smaller neighbour points at its least one; the recursion walks these trees
    from their roots down, so it holds each vertex once (it has UNION ALL only and merges nothing).
    Roots are the least ids of their trees, and edges between two trees go on to the next round.

    max_depth bounds the levels of all rounds together; if an edge is then left between two
    labels, NotConverged is raised. With None they are as many as it takes: one vertex in CUT,
    dealt anew each round, starts a tree itself, so long paths fall into short trees.
    """
    spark = graph.edges.sparkSession
    labels = stage(graph.vertices.select("id", F.col("id").alias("component")), "labels")
    edges = stage(graph.edges, "edges")
    trace: list[dict] = []
    left = max_depth
    limit = "spark.sql.cteRecursionRowLimit"
    before = spark.conf.get(limit)
    while edges.limit(1).count():
        if len(trace) == max_rounds or left is not None and left <= 0:
            raise NotConverged("recursive_sql_cc", trace)
        cut = F.pmod(F.xxhash64("src", F.lit(len(trace))), F.lit(CUT)) == 0 if max_depth is None else F.lit(False)
        up = edges.groupBy("src").agg(F.min("dst").alias("up")).select(F.col("src").alias("id"), F.when((F.col("up") < F.col("src")) & ~cut, F.col("up")).alias("up"))
        up = stage(up, "up")
        up.createOrReplaceTempView("_rec_up")
        sql = f"""
          WITH RECURSIVE tree(id, root, depth) AS (
            SELECT id, id, 0 FROM _rec_up WHERE up IS NULL
            UNION ALL
            SELECT c.id, t.root, t.depth + 1 FROM tree t JOIN _rec_up c ON c.up = t.id
            WHERE t.depth < {int(min(LEVELS, left) if left is not None else LEVELS)})
          SELECT id, root, depth FROM tree"""
        try:
            spark.conf.set(limit, "-1")  # as many rows as vertices
            tree, seen = settle(spark.sql(sql), NO_ROUNDS, {"depth": F.max("depth"), "rows": F.count(F.lit(1))}, "tree")
        finally:
            spark.conf.set(limit, before)
        trace.append({"round": len(trace) + 1, **seen})
        left = None if left is None else left - seen["depth"]
        root = tree.select(F.col("id").alias("component"), "root")
        named = stage(labels.join(root, "component", "left").select("id", F.coalesce("root", "component").alias("component")), "labels")
        ends = [tree.select(F.col("id").alias(c), F.col("root").alias(f"_{c}")) for c in ("src", "dst")]
        new = edges.join(ends[0], "src", "left").join(ends[1], "dst", "left").select(F.coalesce("_src", "src").alias("src"), F.coalesce("_dst", "dst").alias("dst"))
        contracted = stage(new.where("src <> dst").distinct(), "edges")
        for used in (up, tree, labels, edges):
            drop(used)
        labels, edges = named, contracted
    drop(edges)
    return CCResult(labels, sum(t["depth"] for t in trace), trace)
