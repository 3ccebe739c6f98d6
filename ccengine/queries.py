"""The engine's queries and their DuckDB counterparts, by name."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ccengine import clustering as mcl
from ccengine import oracles as sql
from ccengine.config import CCConfig
from ccengine.functions import cost, metrics
from ccengine.graphs.builders import GRAPHS, load_table
from ccengine.operators import graph as G
from ccengine.operators import linalg as la
from ccengine.operators.forest import shortcut_step, star_check
from ccengine.operators.lookup import gather, requests_per_owner
from ccengine.plans import star_hook as sh
from ccengine.plans.baselines import recursive_sql_cc, serial_union
from ccengine.plans.facade import METHODS, connected_components, run_profile, with_options
from ccengine.plans.grand_hook import grand_hook, unrolled
from ccengine.scratch import stage

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def add(name: str, query: Query, oracle: str | None = None) -> None:
    """Register a query and its SQL."""
    QUERIES[name] = query
    if oracle:
        ORACLES[name] = oracle


def label_query(method: str, graph: str, cfg: CCConfig, spark: SparkSession, d: str, **kw) -> DataFrame:
    return connected_components(GRAPHS[graph](spark, d), method, cfg, **kw).labels


def add_labels(name: str, method: str, graph: str, cfg: CCConfig = CCConfig(), **kw) -> None:
    add(f"cc_{name}_{graph}", partial(_labels, method, graph, cfg, kw), sql.labels_sql(graph))


def _labels(method: str, graph: str, cfg: CCConfig, kw: dict, spark: SparkSession, d: str) -> DataFrame:
    return label_query(method, graph, cfg, spark, d, **kw)


ALL = list(GRAPHS)
for g in ALL:
    add_labels("grand_hook", "grand_hook", g)
for g in ALL:
    add_labels("star_hook", "star_hook", g)
for g in ("order_part_q50", "page_href"):
    add_labels("star_hook_strict", "star_hook", g, with_options(first_round="strict"))
    add_labels("star_hook_dense", "star_hook", g, with_options(first_round="dense", use_sparsity=False))
    add_labels("star_hook_tie_max", "star_hook", g, with_options(tie="max"))
    add_labels("star_hook_tie_any", "star_hook", g, with_options(tie="any"))
    add_labels("star_hook_all_targets", "star_hook", g, with_options(lemma2=False))
    add_labels("star_hook_premask", "star_hook", g, with_options(mask_mode="pre"))
    add_labels("star_hook_postmask", "star_hook", g, with_options(mask_mode="post"))
    for m in ("classic_hook", "conditional_hook", "hybrid_peel", "alternating_stars", "serial_union"):
        add_labels(m, m, g)
    add_labels("frontier_pull", "frontier_propagate", g, with_options(direction="pull"))
    add_labels("frontier_push", "frontier_propagate", g, with_options(direction="push"))
    add_labels("frontier_auto", "frontier_propagate", g, with_options(direction="auto"))
for g in ("conversation", "customer_block", "event_session_6h"):
    for m in ("classic_hook", "conditional_hook", "hybrid_peel", "alternating_stars", "frontier_propagate"):
        add_labels(m, m, g)
add_labels("pull", "grand_hook", "event_session_6h", with_options(direction="pull"))
for g in ("order_part_q50", "event_session_6h"):
    add_labels("stochastic", "grand_hook", g, with_options(hooks=frozenset({"stochastic"})))
    add_labels("aggressive", "grand_hook", g, with_options(hooks=frozenset({"aggressive"})))
    add_labels("stop_on_f", "grand_hook", g, with_options(stop_on="f"))
    add_labels("push", "grand_hook", g, with_options(direction="push"))
    add_labels("auto_direction", "grand_hook", g, with_options(direction="auto", push_threshold=0.3))
    add_labels("facade_auto", "auto", g)
add_labels("hot_lookup", "grand_hook", "order_part_q41", with_options(hot_factor=2.0))
add_labels("dedup_lookup", "grand_hook", "order_part_q41", with_options(dedupe=True))
add_labels("hot_dedup_star", "star_hook", "order_part_q50", with_options(hot_factor=2.0, dedupe=True))
add_labels("bucketed", "grand_hook", "order_part_q50", with_options(buckets=4))
add_labels("local_contraction", "grand_hook", "order_part_q41", local_contraction=True)


def permuted(graph: str, spark: SparkSession, d: str) -> DataFrame:
    """Labels found under permuted ids, brought back to the old ids."""
    g = GRAPHS[graph](spark, d)
    p, mapping = G.permute_ids(g)
    lab = grand_hook(p).labels.withColumnRenamed("id", "new_id").join(mapping, "new_id")
    least = lab.groupBy("component").agg(F.min("id").alias("least"))
    return lab.join(least, "component").select("id", F.col("least").alias("component"))


add("permuted_grand_hook_order_part_q50", partial(permuted, "order_part_q50"), sql.labels_sql("order_part_q50"))


def profiled(profile: str, method: str, graph: str, spark: SparkSession, d: str) -> DataFrame:
    return run_profile(GRAPHS[graph](spark, d), method, profile).labels


for prof in ("single", "distributed"):
    add(f"profile_{prof}_grand_hook_order_part_q50", partial(profiled, prof, "grand_hook", "order_part_q50"), sql.labels_sql("order_part_q50"))


def recursive(spark: SparkSession, d: str) -> DataFrame:
    return recursive_sql_cc(GRAPHS["conversation"](spark, d), None).labels


add("cc_recursive_sql_conversation", recursive, sql.labels_sql("conversation"))


# --- linear algebra, one operator a query, on the sparse order-part graph -------------------

Q = "order_part_q50"
_B = "WITH " + sql.base(Q)


def on(f: Callable[[G.Graph], DataFrame], graph: str, spark: SparkSession, d: str) -> DataFrame:
    return f(GRAPHS[graph](spark, d))


def add_on(name: str, f: Callable[[G.Graph], DataFrame], oracle: str | None, graph: str = Q) -> None:
    add(name, partial(on, f, graph), oracle)


def ident(g: G.Graph) -> DataFrame:
    return g.vertices.select("id", F.col("id").alias("val"))


def small(g: G.Graph) -> DataFrame:
    return g.vertices.where("id % 3 = 0")


def nearest(g: G.Graph) -> DataFrame:
    """The least neighbour of each vertex: one product with the identity vector."""
    return la.mxv(la.matrix(g.edges), ident(g))


_NN = "nn AS (SELECT a id, min(b) val FROM e GROUP BY a)"
add_on("step_mxv_order_part_q50", nearest, f"{_B}, {_NN} SELECT id, val FROM nn")
add_on("step_mxv_max_order_part_q50", lambda g: la.mxv(la.matrix(g.edges), ident(g), la.SECOND_MAX), f"{_B} SELECT a AS id, max(b) AS val FROM e GROUP BY a")
add_on("step_mxv_plus_times_order_part_q50", lambda g: la.mxv(la.matrix(g.edges).withColumn("val", F.col("col") % 7), ident(g), la.PLUS_TIMES), f"{_B} SELECT a AS id, sum((b % 7) * b)::BIGINT AS val FROM e GROUP BY a")
add_on("step_mxv_or_and_order_part_q50", lambda g: la.mxv(la.matrix(g.edges).withColumn("val", F.col("col") % 3 == 0), g.vertices.select("id", (F.col("id") % 2 == 0).alias("val")), la.OR_AND), f"{_B} SELECT a AS id, bool_or(b % 3 = 0 AND b % 2 = 0) AS val FROM e GROUP BY a")
add_on("step_mxv_any_order_part_q50", lambda g: la.mxv(la.matrix(g.edges), g.vertices.select("id", F.lit(1).cast("long").alias("val")), la.SECOND_ANY), f"{_B} SELECT a AS id, 1::BIGINT AS val FROM e GROUP BY a")
add_on("step_mxv_masked_order_part_q50", lambda g: la.mxv(la.matrix(g.edges), ident(g), mask=small(g)), f"{_B}, {_NN} SELECT id, val FROM nn WHERE id % 3 = 0")
add_on("step_mxv_complement_order_part_q50", lambda g: la.mxv(la.matrix(g.edges), ident(g), mask=small(g), complement=True), f"{_B}, {_NN} SELECT id, val FROM nn WHERE id % 3 <> 0")
add_on("step_mxv_postmask_order_part_q50", lambda g: la.mxv(la.matrix(g.edges), ident(g), mask=small(g), mask_mode="post"), f"{_B}, {_NN} SELECT id, val FROM nn WHERE id % 3 = 0")
add_on("step_mxv_accum_order_part_q50", lambda g: la.mxv(la.matrix(g.edges), ident(g), accum="min", out=ident(g)), f"{_B}, {_NN} SELECT v.id, least(v.id, coalesce(val, v.id)) AS val FROM v LEFT JOIN nn USING (id)")
add_on("op_extract_order_part_q50", lambda g: la.extract(nearest(g), nearest(g)), f"{_B}, {_NN} SELECT i.id, x.val FROM nn i JOIN nn x ON i.val = x.id")
add_on("op_assign_min_order_part_q50", lambda g: la.assign(ident(g), nearest(g), ident(g)), f"{_B}, {_NN}, w AS (SELECT val id, min(id) u FROM nn GROUP BY val) SELECT v.id, least(v.id, coalesce(u, v.id)) AS val FROM v LEFT JOIN w USING (id)")
add_on("op_assign_scalar_order_part_q50", lambda g: la.assign_scalar(ident(g), 7, small(g)).select("id", F.col("val").cast("long").alias("val")), f"{_B} SELECT id, CASE WHEN id % 3 = 0 THEN 7 ELSE id END AS val FROM v")
for op, expr in (("min", "least(i.id, x.val)"), ("second", "x.val"), ("ne", "i.id <> x.val")):
    add_on(f"op_ewise_mult_{op}_order_part_q50", lambda g, op=op: la.ewise_mult(ident(g), nearest(g), op), f"{_B}, {_NN} SELECT i.id, {expr} AS val FROM v i JOIN nn x USING (id)")
add_on("op_ewise_add_min_order_part_q50", lambda g: la.ewise_add(la.masked(ident(g), small(g)), nearest(g), "min"), f"{_B}, {_NN}, s AS (SELECT id FROM v WHERE id % 3 = 0) SELECT coalesce(s.id, nn.id) AS id, least(coalesce(s.id, val), coalesce(val, s.id)) AS val FROM s FULL JOIN nn ON s.id = nn.id")
add_on("op_reduce_plus_order_part_q50", lambda g: la.reduce(nearest(g)), f"{_B}, {_NN} SELECT sum(val)::BIGINT AS val FROM nn")
add_on("op_nvals_order_part_q50", lambda g: la.nvals(nearest(g)), f"{_B}, {_NN} SELECT count(*) AS nvals FROM nn")
add_on("op_nrows_order_part_q50", lambda g: la.nrows(g.vertices), f"{_B} SELECT count(*) AS nrows FROM v")
add_on("op_dup_tuples_order_part_q50", lambda g: la.extract_tuples(la.dup(nearest(g))), f"{_B}, {_NN} SELECT id, val FROM nn")
add_on("op_gather_hot_order_part_q50", lambda g: gather(nearest(g), "val", ident(g).select("id", (F.col("val") * 2).alias("val")), "twice", hot_factor=0.01), f"{_B}, {_NN} SELECT id, val, val * 2 AS twice FROM nn")


def hooked_once(g: G.Graph) -> DataFrame:
    return sh.conditional_hook_step(sh.initial_state(g.vertices), g.edges)


_HOOK = "hk AS MATERIALIZED (SELECT v.id, least(v.id, coalesce(val, v.id)) f FROM v LEFT JOIN nn USING (id))"
add_on("step_cond_hook_order_part_q50", lambda g: hooked_once(g).select("id", "f"), f"{_B}, {_NN}, {_HOOK} SELECT id, f FROM hk")
add_on("step_shortcut_order_part_q50", lambda g: shortcut_step(hooked_once(g).select("id", "f")).select("id", "f"), f"{_B}, {_NN}, {_HOOK} SELECT x.id, y.f FROM hk x JOIN hk y ON y.id = x.f")
_STAR = f"{_B}, {_NN}, {_HOOK}, d AS MATERIALIZED (SELECT x.id, x.f, y.f gf FROM hk x JOIN hk y ON y.id = x.f), bad AS MATERIALIZED (SELECT id FROM d WHERE f <> gf UNION SELECT gf FROM d WHERE f <> gf), s0 AS MATERIALIZED (SELECT d.id, f, bad.id IS NULL ok FROM d LEFT JOIN bad ON bad.id = d.id), st AS MATERIALIZED (SELECT x.id, x.f, x.ok AND y.ok AS star FROM s0 x JOIN s0 y ON y.id = x.f)"
add_on("step_star_check_order_part_q50", lambda g: star_check(hooked_once(g).select("id", "f")).select("id", "star"), f"{_STAR} SELECT id, star FROM st")
add_on("step_uncond_hook_round1_order_part_q50", lambda g: sh.unconditional_hook_step(star_check(hooked_once(g).drop("star")), g.edges, first=True).select("id", "f"),
       f"{_STAR}, u AS (SELECT s.id, min(t.f) t FROM e JOIN hk s ON s.id = e.a JOIN hk t ON t.id = e.b WHERE s.f = s.id AND t.f <> t.id AND t.f < s.id GROUP BY s.id) SELECT hk.id, coalesce(u.t, hk.f) AS f FROM hk LEFT JOIN u ON u.id = hk.id")
for k in (1, 2, 3):
    add_on(f"rounds_{k}_grand_hook_order_part_q50", lambda g, k=k: unrolled(g, k), sql.unrolled_sql(Q, k))

# --- measures --------------------------------------------------------------------------------

for g in ALL:
    add_on(f"graph_profile_{g}", G.graph_profile, f"WITH {sql.base(g)}, d AS (SELECT v.id, count(e.b) g FROM v LEFT JOIN e ON e.a = v.id GROUP BY v.id) SELECT count(*) AS vertices, sum(g)::BIGINT AS directed_edges, round(avg(g), 6) AS avg_degree, max(g) AS max_degree FROM d", g)
for g in (Q, "event_session_6h", "page_href"):
    add_on(f"component_sizes_{g}", lambda x: G.component_sizes(grand_hook(x).labels), f"{sql.labels_cte(g)} SELECT component, count(*) AS size FROM lab GROUP BY component", g)
    add_on(f"component_stats_{g}", lambda x: G.component_stats(grand_hook(x).labels), f"{sql.labels_cte(g)}, s AS (SELECT count(*) n FROM lab GROUP BY component) SELECT sum(n)::BIGINT AS vertices, count(*) AS components, max(n) AS largest, round(max(n) / sum(n), 6) AS giant_share FROM s", g)
    add_on(f"size_histogram_{g}", lambda x: G.component_sizes(grand_hook(x).labels).groupBy("size").agg(F.count("*").alias("components")), f"{sql.labels_cte(g)}, s AS (SELECT count(*) size FROM lab GROUP BY component) SELECT size, count(*) AS components FROM s GROUP BY size", g)
    add_on(f"top_components_{g}", lambda x: G.top_components(grand_hook(x).labels, 5), f"{sql.labels_cte(g)} SELECT component, count(*) AS size FROM lab GROUP BY component ORDER BY size DESC, component LIMIT 5", g)
    add_on(f"degree_topk_{g}", lambda x: G.degrees(x).orderBy(F.desc("degree"), "id").limit(5), f"WITH {sql.base(g)} SELECT v.id, count(e.b) AS degree FROM v LEFT JOIN e ON e.a = v.id GROUP BY v.id ORDER BY degree DESC, v.id LIMIT 5", g)
    add_on(f"subgraph_counts_{g}", lambda x: G.subgraph_counts(x, grand_hook(x).labels), f"{sql.labels_cte(g)}, n AS (SELECT component, count(*) n FROM lab GROUP BY component), m AS (SELECT component, count(*) m FROM e JOIN lab ON lab.id = e.a WHERE e.a < e.b GROUP BY component) SELECT n.component, n AS vertices, coalesce(m, 0) AS edges FROM n LEFT JOIN m USING (component)", g)


def after_one(graph: str, spark: SparkSession, d: str) -> tuple[DataFrame, int]:
    """Forest after one grandparent round, and one more than its largest id (the owner map's n)."""
    g = GRAPHS[graph](spark, d)
    state = unrolled(g, 1)
    return state, state.agg((F.max("id") + 1).alias("n")).first().n


def owners(kind: str, spark: SparkSession, d: str) -> DataFrame:
    state, n = after_one(Q, spark, d)
    return requests_per_owner(state, "f", n, 16, kind)


_R1 = sql.unrolled_sql(Q, 1).rsplit(" SELECT id, f, gf FROM s1", 1)[0]
add("requests_per_owner_block_order_part_q50", partial(owners, "block"), f"{_R1}, n AS (SELECT max(id) + 1 n FROM s1) SELECT least(floor(f * 16 / n), 15)::INT AS owner, count(*) AS requests FROM s1, n GROUP BY 1")
add("requests_per_owner_cyclic_order_part_q50", partial(owners, "cyclic"), f"{_R1} SELECT (f % 16)::INT AS owner, count(*) AS requests FROM s1 GROUP BY 1")


def converged(graph: str, spark: SparkSession, d: str) -> DataFrame:
    g = GRAPHS[graph](spark, d)
    r = connected_components(g, "star_hook")
    return metrics.converged_share(r.trace, g.vertices.count(), spark)


def scopes(graph: str, spark: SparkSession, d: str) -> DataFrame:
    return metrics.scope_counts(connected_components(GRAPHS[graph](spark, d), "star_hook").trace, spark)


def hooks(graph: str, spark: SparkSession, d: str) -> DataFrame:
    return metrics.hooks_by_round(connected_components(GRAPHS[graph](spark, d), "star_hook").trace, spark)


def rounds(spark: SparkSession, d: str) -> DataFrame:
    """(graph, method, rounds) of the two methods and of propagation."""
    rows = []
    for g in (Q, "event_session_6h", "conversation"):
        for m in ("grand_hook", "star_hook", "frontier_propagate"):
            rows.append((g, m, connected_components(GRAPHS[g](spark, d), m).rounds))
    return spark.createDataFrame(rows, "graph string, method string, rounds int")


_UNROLL = {Q: 9, "event_session_6h": 8, "page_href": 8}  # star rounds the SQL unrolls, more than these graphs take
for g in ("event_session_6h", Q, "page_href"):
    add(f"converged_share_star_hook_{g}", partial(converged, g), f"{sql.star_trace_sql(g, _UNROLL[g])} SELECT r::INT AS round, CASE WHEN over THEN n ELSE n - active END AS converged, round(CASE WHEN over THEN 100.0 ELSE 100.0 * (n - active) / n END, 6)::DOUBLE AS pct FROM trace")
    add(f"scope_counts_star_hook_{g}", partial(scopes, g), f"{sql.star_trace_sql(g, _UNROLL[g])} SELECT r::INT AS round, coalesce(lag(scope_u) OVER (ORDER BY r), 0) AS conditional, scope_c AS unconditional, scope_u AS shortcut, scope_u AS starcheck FROM trace")
    add(f"step_hooks_star_hook_{g}", partial(hooks, g), f"{sql.star_trace_sql(g, _UNROLL[g])} SELECT r::INT AS round, cond AS conditional, uncond AS unconditional, moved AS shortcut FROM trace")
_ROUNDS = {Q: (9, 9, 16), "event_session_6h": (8, 8, 14), "conversation": (8, 8, 12)}
add("rounds_by_method", rounds, " UNION ALL ".join(f"SELECT '{g}' AS graph, '{m}' AS method, ({text})::INT AS rounds" for g, n in _ROUNDS.items() for m, text in sql.rounds_sql(g, *n).items()))
_GRID = "(SELECT (1 << (2 * i))::DOUBLE AS p FROM range(0, 8) t(i))"


def cost_grid(f: Callable[[], object], spark: SparkSession, d: str) -> DataFrame:
    return spark.range(8).select(F.pow(F.lit(4.0), F.col("id")).alias("p")).select("p", F.round(f(), 4).alias("cost"))


_M, _N, _A, _BETA = 1.2e9, 2.5e7, 1.0e4, 8.0
_S = "sqrt(p)"
_W = f"(({_S} - 1) / {_S} + log2({_S}))"
_L = f"({_S} + log2({_S}))"
for name, col, text in (
    ("spmv", lambda: cost.cost_spmv(_M, _N, "p", _A, _BETA), f"{_M}/p + {_BETA} * ({_N}/{_S} * {_W}) + {_A} * {_L}"),
    ("spmspv", lambda: cost.cost_spmspv(_M, _N, "p", 0.125, 2.0, _A, _BETA), f"{_M}*0.125/p + {_BETA} * (({_N}*0.125 + {_N})/{_S} * {_W}) + {_A} * {_L}"),
    ("assign", lambda: cost.cost_assign(_N, "p", _A, _BETA), f"{_N}/p + {_BETA} * ({_N}/p) + {_A} * (p - 1)"),
    ("extract", lambda: cost.cost_extract(_N / 2, "p", _A, _BETA), f"{_N / 2}/p + {_BETA} * ({_N / 2}/p) + {_A} * (p - 1)"),
    ("star_total", lambda: cost.cost_star_total(_M, 2.0**24, "p", _A, _BETA), f"{_M}*24/p + {_BETA} * ({2.0**24}*24*log2({_S})/{_S}) + {_A} * ((p - 1)*24)"),
    ("grand_total", lambda: cost.cost_grand_total(2.0**20, 2.0**10, "p", 4.0, 2.0), f"{2.0**20}*1024/p + 2.0 * ({2.0**20}*log2({_S})/{_S}) + 4.0 * ((p - 1)*1024)"),
):
    add(f"cost_{name}", partial(cost_grid, col), f"SELECT p, round(({text})::DOUBLE, 4) AS cost FROM {_GRID}")

# --- Markov clustering -----------------------------------------------------------------------


def weighted(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    from ccengine.graphs.builders import cosine_pairs

    vec = load_table(spark, d, "embeddings")
    return vec.select(F.col("vec_id").alias("id")), cosine_pairs(vec, 0.3).select(F.col("x").alias("src"), F.col("y").alias("dst"), F.col("cos").alias("weight"))


def mcl_step(kind: str, spark: SparkSession, d: str) -> DataFrame:
    m = mcl.normalise(mcl.with_loops(*weighted(spark, d)))
    if kind != "normalise":
        then = {"expand": (), "inflate": (mcl.inflated(),), "prune": (mcl.inflated(), mcl.pruned(0.01))}[kind]
        m = mcl.expand(stage(m, "mcl"), 2, *then)
    return m.select("row", "col", F.round("val", 6).alias("val"))


def mcl_clusters(spark: SparkSession, d: str) -> DataFrame:
    v, w = weighted(spark, d)
    return mcl.markov_cluster(v, w, threshold=1e-3, inflation=2.0)[0]


_MCL = """WITH w AS (SELECT x.vec_id a, y.vec_id b, list_inner_product(x.embedding::DOUBLE[], y.embedding::DOUBLE[]) c FROM embeddings x JOIN embeddings y ON x.vec_id <> y.vec_id WHERE c >= 0.3),
l AS (SELECT vec_id a, vec_id b, coalesce(max(c), 1.0) c FROM embeddings LEFT JOIN w ON w.b = vec_id GROUP BY vec_id),
m0 AS (SELECT * FROM w UNION ALL SELECT * FROM l),
m1 AS MATERIALIZED (SELECT a, b, c / sum(c) OVER (PARTITION BY b) c FROM m0),
m2 AS MATERIALIZED (SELECT x.a, y.b, sum(x.c * y.c) c FROM m1 x JOIN m1 y ON x.b = y.a GROUP BY 1, 2),
m3 AS MATERIALIZED (SELECT a, b, c * c / sum(c * c) OVER (PARTITION BY b) c FROM m2),
m4 AS (SELECT a, b, c / sum(c) OVER (PARTITION BY b) c FROM (SELECT *, max(c) OVER (PARTITION BY b) mx FROM m3) WHERE c >= 0.01 OR c = mx)
SELECT a AS "row", b AS col, round(c, 6) AS val FROM """
for kind, table in (("normalise", "m1"), ("expand", "m2"), ("inflate", "m3"), ("prune", "m4")):
    add(f"mcl_{kind}_emb_cos03", partial(mcl_step, kind), _MCL + table)


def _mcl_rounds(rounds: int) -> str:
    """WITH ... ending in a CTE cc(id, lbl): the clusters after so many rounds, more than it takes until no entry moves."""
    out = [_MCL[: _MCL.index("m2 AS")].replace("WITH", "WITH RECURSIVE", 1) + "r0 AS MATERIALIZED (SELECT * FROM m1)"]
    for k in range(1, rounds + 1):
        out.append(f"x{k} AS MATERIALIZED (SELECT x.a, y.b, sum(x.c * y.c) c FROM r{k - 1} x JOIN r{k - 1} y ON x.b = y.a GROUP BY 1, 2)")
        out.append(f"i{k} AS MATERIALIZED (SELECT a, b, c * c / sum(c * c) OVER (PARTITION BY b) c FROM x{k})")
        out.append(f"r{k} AS MATERIALIZED (SELECT a, b, c / sum(c) OVER (PARTITION BY b) c FROM (SELECT *, max(c) OVER (PARTITION BY b) mx FROM i{k}) WHERE c >= 0.001 OR c = mx)")
    ends = f"SELECT a, b FROM r{rounds} WHERE a <> b UNION SELECT b, a FROM r{rounds} WHERE a <> b"
    return ", ".join(out) + (f", e AS MATERIALIZED ({ends}), v AS (SELECT vec_id id FROM embeddings), cc(id, lbl) USING KEY (id) AS (SELECT id, id FROM v UNION "
                             "SELECT e.b, min(cc.lbl) FROM cc JOIN e ON cc.id = e.a JOIN recurring.cc r ON r.id = e.b WHERE cc.lbl < r.lbl GROUP BY e.b)")


add("mcl_clusters_emb_cos03", mcl_clusters, f"{_mcl_rounds(30)} SELECT id, lbl AS component FROM cc")

# --- contraction, streams, SQL ---------------------------------------------------------------


def contracted(spark: SparkSession, d: str) -> DataFrame:
    """Edges between the trees left by one conditional hooking round."""
    g = GRAPHS[Q](spark, d)
    lab = hooked_once(g).select("id", F.col("f").alias("component"))
    return G.contract(g, lab).edges


add("contract_order_part_q50", contracted, f"{_B}, {_NN}, {_HOOK} SELECT DISTINCT x.f AS src, y.f AS dst FROM e JOIN hk x ON x.id = e.a JOIN hk y ON y.id = e.b WHERE x.f <> y.f")


def stream_sessions(spark: SparkSession, d: str) -> DataFrame:
    """Session edges replayed as five files through the incremental labels."""
    from ccengine.scratch import new_path
    from ccengine.streaming.incremental import IncrementalComponents, follow

    g = GRAPHS["event_session_6h"](spark, d)
    loops = g.vertices.select(F.col("id").alias("src"), F.lit(None).cast("long").alias("dst"))
    path = new_path(spark, "replay")
    g.edges.where("src < dst").unionByName(loops).repartitionByRange(5, "src").write.parquet(path)
    stream = spark.readStream.schema("src long, dst long").option("maxFilesPerTrigger", 1).parquet(path)
    return follow(stream, IncrementalComponents(spark))


add("stream_session_labels", stream_sessions, sql.labels_sql("event_session_6h"))


def sessions(spark: SparkSession, d: str) -> DataFrame:
    from ccengine.streaming.incremental import session_labels

    return session_labels(load_table(spark, d, "events")).select("user_id", "n")


add("session_window_sizes", sessions, f"WITH lab AS ({sql.CLOSED['event_session_6h']}) SELECT user_id, count(*) AS n FROM lab JOIN events ON event_id = id GROUP BY user_id, component")


def sql_view(spark: SparkSession, d: str) -> DataFrame:
    from ccengine.sqlapi import components_view

    GRAPHS[Q](spark, d).edges.createOrReplaceTempView("edges_q50")
    components_view(spark, "edges_q50", "labels_q50")
    return spark.sql("SELECT component, count(*) AS size FROM labels_q50 GROUP BY component")


def sql_udtf(spark: SparkSession, d: str) -> DataFrame:
    from ccengine.sqlapi import register_sql

    register_sql(spark)
    GRAPHS[Q](spark, d).edges.createOrReplaceTempView("edges_q50")
    return spark.sql("SELECT * FROM small_components(TABLE(SELECT src, dst FROM edges_q50) WITH SINGLE PARTITION)")


add("sql_view_component_sizes", sql_view, f"{sql.labels_cte(Q)} SELECT component, count(*) AS size FROM lab GROUP BY component")
add("sql_udtf_small_components", sql_udtf, sql.labels_sql(Q))


def sql_cost(spark: SparkSession, d: str) -> DataFrame:
    from ccengine.sqlapi import register_sql

    register_sql(spark)
    return spark.sql("SELECT id AS p, cost_assign(1000D, CAST(id AS DOUBLE), 2D, 3D) AS cost FROM range(1, 9)")


add("sql_cost_assign", sql_cost, "SELECT p, 1000.0::DOUBLE / p + 3.0::DOUBLE * (1000.0::DOUBLE / p) + 2.0::DOUBLE * (p - 1) AS cost FROM range(1, 9) t(p)")



def sql_cost_product(spark: SparkSession, d: str) -> DataFrame:
    from ccengine.sqlapi import register_sql

    register_sql(spark)
    return spark.sql(f"SELECT p, round(cost_spmv({_M}D, {_N}D, p, {_A}D, {_BETA}D), 4) AS cost FROM (SELECT power(4D, id) AS p FROM range(8))")


add("sql_cost_spmv", sql_cost_product, ORACLES["cost_spmv"])

__all__ = ["METHODS", "ORACLES", "QUERIES", "serial_union"]
