"""Methods, variants and baselines against union-find and the hand fixtures."""

from __future__ import annotations

import random

import pytest

from ccengine.config import CCConfig, NotConverged
from ccengine.operators.forest import check_forest, partition_diff, star_check, tree_levels
from ccengine.operators.graph import Graph, component_sizes, contract, graph_from_adjacency, graph_from_edges, permute_ids, validate_graph
from ccengine.plans.baselines import frontier_propagate, hybrid_peel, recursive_sql_cc, serial_union
from ccengine.plans.facade import METHODS, connected_components, run_profile, with_options
from ccengine.plans.grand_hook import grand_hook, round_plan, unrolled
from ccengine.plans.star_hook import star_hook

HAND = {
    "P2": ([(0, 1)], [2]),
    "P5": ([(0, 3), (3, 2), (2, 4), (4, 1)], []),
    "P6": ([(0, 2), (2, 3), (1, 4), (4, 5), (3, 4)], []),
    "P9": ([(0, 5), (5, 6), (6, 2), (2, 7), (7, 1), (1, 8), (3, 4)], [9]),
    "K4": ([(a, b) for a in range(4) for b in range(a)], []),
    "ring8": ([(i, (i + 1) % 8) for i in range(8)], []),
    "path8": ([(i, i + 1) for i in range(7)], []),
    "loops": ([(0, 0), (1, 1)], []),
    "dups": ([(0, 1), (1, 0), (0, 1)], []),
    "far": ([(-9, -9223372036854775807)], [0]),
    "nulls": ([(0, None), (None, 1), (0, 2)], [1]),
}


def union_find(edges, ids):
    up = {i: i for i in ids}
    for a, b in edges:
        for x in (a, b):
            if x is not None:
                up.setdefault(x, x)

    def find(x):
        while up[x] != x:
            up[x] = up[up[x]]
            x = up[x]
        return x

    for a, b in edges:
        if a is not None and b is not None:
            x, y = find(a), find(b)
            up[max(x, y)] = min(x, y)
    return {i: find(i) for i in up}


def make(spark, edges, ids=()):
    return graph_from_edges(spark.createDataFrame(edges, "src long, dst long"), spark.createDataFrame([(i,) for i in ids], "id long"))


def random_batch(seed=5, graphs=25):
    """Many small graphs in one id space."""
    r = random.Random(seed)
    edges, ids = [], []
    for g in range(graphs):
        n = r.randint(2, 40)
        ids += [1000 * g + v for v in range(n)]
        perm = r.sample(range(n), n)
        edges += [(1000 * g + perm[r.randrange(n)], 1000 * g + perm[r.randrange(n)]) for _ in range(r.randint(0, 2 * n))]
    return edges, ids


def hand_batch():
    """All hand fixtures but the ones with extreme ids, in one id space."""
    edges, ids = [], []
    for k, (name, (e, extra)) in enumerate(HAND.items()):
        if name == "far":
            continue
        base = 100_000 + 100 * k
        shift = lambda x, base=base: None if x is None else x + base
        edges += [(shift(a), shift(b)) for a, b in e]
        ids += [shift(x) for x in extra]
    return edges, ids


@pytest.fixture(scope="module")
def batch(spark):
    e1, i1 = random_batch()
    e2, i2 = hand_batch()
    edges, ids = e1 + e2, i1 + i2
    g = make(spark, edges, ids)
    g = Graph(g.vertices.persist(), g.edges.persist())
    return g, union_find(edges, ids)


def labels(df):
    return {r.id: r.component for r in df.collect()}


CONFIGS = {
    "stochastic": ("grand_hook", with_options(hooks=frozenset({"stochastic"}))),
    "aggressive": ("grand_hook", with_options(hooks=frozenset({"aggressive"}))),
    "stop_on_f": ("grand_hook", with_options(stop_on="f")),
    "push": ("grand_hook", with_options(direction="push")),
    "auto": ("grand_hook", with_options(direction="auto", push_threshold=0.9)),
    "hot": ("grand_hook", with_options(hot_factor=0.05, dedupe=True)),
    "strict": ("star_hook", with_options(first_round="strict")),
    "dense": ("star_hook", with_options(first_round="dense", use_sparsity=False)),
    "tie_max": ("star_hook", with_options(tie="max")),
    "tie_any": ("star_hook", with_options(tie="any")),
    "no_lemma2": ("star_hook", with_options(lemma2=False)),
    "post": ("star_hook", with_options(mask_mode="post", prune_every=1)),
    "frontier_push": ("frontier_propagate", with_options(direction="push")),
    "frontier_auto": ("frontier_propagate", with_options(direction="auto")),
} | {m: (m, CCConfig()) for m in METHODS}


@pytest.mark.parametrize("name", CONFIGS)
def test_all_methods_agree_with_union_find(batch, name):
    g, want = batch
    method, cfg = CONFIGS[name]
    assert labels(connected_components(g, method, cfg).labels) == want


def test_serial_contraction_permutation_profiles(batch, spark):
    g, want = batch
    assert labels(serial_union(g).labels) == want
    assert labels(connected_components(g, "auto", local_contraction=True).labels) == want
    assert labels(run_profile(g, "grand_hook", "distributed").labels) == want
    assert labels(hybrid_peel(g, peel_first=True).labels) == want
    p, mapping = permute_ids(g)
    assert component_sizes(grand_hook(p).labels).count() == len(set(want.values()))
    assert contract(g, grand_hook(g).labels).edges.count() == 0
    with pytest.raises(ValueError):
        serial_union(g, max_serial_edges=10)


def test_far_ids_empty_graphs_and_bad_input(spark):
    e, i = HAND["far"]
    for m in ("grand_hook", "star_hook"):
        assert labels(connected_components(make(spark, e, i), m).labels) == union_find(e, i)
        assert labels(connected_components(make(spark, [], []), m).labels) == {}
        assert labels(connected_components(make(spark, [], [3, 4]), m).labels) == {3: 3, 4: 4}
    e, i = HAND["nulls"]
    assert validate_graph(spark.createDataFrame(e, "src long, dst long")) == {"rows": 3, "nulls": 2, "loops": 0}
    with pytest.raises(TypeError):
        validate_graph(spark.createDataFrame([("a", 1)], "src string, dst long"))
    adj = spark.createDataFrame([(1, [2, 3]), (4, [])], "id long, nbrs array<long>")
    assert labels(grand_hook(graph_from_adjacency(adj)).labels) == {1: 1, 2: 1, 3: 1, 4: 4}


def test_not_converged_is_an_error(spark):
    g = make(spark, HAND["path8"][0])
    with pytest.raises(NotConverged) as e:
        frontier_propagate(g, with_options(max_rounds=2))
    assert len(e.value.trace) == 2


# States of the grandparent method after each round (f, gf).
STATES = {
    "P5": [([0, 1, 2, 0, 1], [0, 1, 2, 0, 1]), ([0, 1, 0, 0, 1], [0, 1, 0, 0, 1]), ([0] * 5, [0] * 5)],
    "P6": [([0, 1, 0, 2, 1, 4], [0, 1, 0, 0, 1, 1]), ([0, 0, 0, 0, 0, 1], [0] * 6)],
    "path8": [([0, 0, 1, 2, 3, 4, 5, 6], [0, 0, 0, 1, 2, 3, 4, 5]), ([0, 0, 0, 0, 1, 2, 3, 4], [0, 0, 0, 0, 0, 0, 0, 1])],
    "ring8": [([0, 0, 1, 2, 3, 4, 5, 0], [0, 0, 0, 1, 2, 3, 4, 0]), ([0, 0, 0, 0, 1, 0, 0, 0], [0] * 8)],
}


@pytest.mark.parametrize("name", STATES)
def test_states_of_the_grandparent_method(spark, name):
    g = make(spark, *HAND[name])
    for k, (f, gf) in enumerate(STATES[name], 1):
        rows = unrolled(g, k).orderBy("id").collect()
        assert ([r.f for r in rows], [r.gf for r in rows]) == (f, gf)


def test_hooks_of_the_star_method(spark):
    hooks = lambda name: [(t["cond_hooks"], t["uncond_hooks"]) for t in star_hook(make(spark, *HAND[name])).trace]
    assert hooks("P5")[:2] == [(2, 1), (1, 0)]
    assert hooks("P6")[:2] == [(4, 0), (1, 0)]
    r = star_hook(make(spark, *HAND["P9"]))
    assert [(t["cond_hooks"], t["uncond_hooks"]) for t in r.trace][:2] == [(5, 1), (1, 0)]
    assert [round(t["converged_pct"]) for t in r.trace] == [0, 30, 100]


# Parents and the star flags they give.
STARS = [([0, 0, 0, 0], "TTTT"), ([0, 0, 1, 2], "FFFF"), ([0, 0, 1, 3, 3], "FFFTT"), ([0, 0, 0, 1, 4, 4], "FFFFTT")]


@pytest.mark.parametrize("f, want", STARS)
def test_star_check(spark, f, want):
    state = spark.createDataFrame(list(enumerate(f)), "id long, f long")
    for skew in ({}, {"hot_factor": 0.1}, {"dedupe": True}):
        got = star_check(state, **skew).orderBy("id").collect()
        assert "".join("FT"[r.star] for r in got) == want


def test_forest_diagnostics(spark):
    good = spark.createDataFrame([(0, 0), (1, 0), (2, 1), (3, 2)], "id long, f long")
    bad = spark.createDataFrame([(0, 1), (1, 2), (2, 0)], "id long, f long")
    assert check_forest(good) and not check_forest(bad, 8)
    assert {r.id: r.level for r in tree_levels(good).collect()} == {0: 1, 1: 2, 2: 3, 3: 4}
    a = spark.createDataFrame([(1, 1), (2, 1)], "id long, c long")
    assert partition_diff(a, a).count() == 0 and partition_diff(a, a.where("id = 1")).count() == 1


def test_audits_of_retirement(batch):
    """No edge joins a component retired early with anything else, and the forest has no cycle."""
    g, want = batch
    r = star_hook(g)
    assert check_forest(r.state)
    f = r.state.select("id", "f", "retired_round")
    crossing = g.edges.join(f.toDF("src", "fa", "ra"), "src").join(f.toDF("dst", "fb", "rb"), "dst").where("ra <> rb or fa <> fb")
    assert crossing.count() == 0
    assert r.rounds <= 3 * 12
    assert abs(r.rounds - grand_hook(g).rounds) <= 4


def test_recursive_sql(spark):
    e, i = HAND["P9"]
    assert labels(recursive_sql_cc(make(spark, e, i), 9).labels) == union_find(e, i)
    with pytest.raises(NotConverged):
        recursive_sql_cc(make(spark, *HAND["path8"]), 4)


def test_recursive_sql_of_any_depth(batch, spark):
    """A path of 300 and a graph whose walks are more than Spark's recursion may hold."""
    e = [(i, i + 1) for i in range(299)] + [(1000 + 10 * i + j, 1001 + 10 * i + j) for i in range(400) for j in range(7)]
    assert labels(recursive_sql_cc(make(spark, e), None).labels) == union_find(e, [])
    g, want = batch
    assert labels(recursive_sql_cc(g, None).labels) == want


def test_plan_stays_in_the_engine(batch):
    """One round has no Python, no product without keys, and few exchanges."""
    g, _ = batch
    from ccengine.plans.grand_hook import initial_state

    plan = round_plan(g.edges, initial_state(g.vertices), CCConfig(), False)
    text = plan._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in text and "CartesianProduct" not in text and "NestedLoop" not in text
    hot = round_plan(g.edges, initial_state(g.vertices), with_options(hot_factor=1.0), False)
    assert "BroadcastHashJoin" in hot._jdf.queryExecution().executedPlan().toString() or "Broadcast" in hot._jdf.queryExecution().optimizedPlan().toString()


def test_bucketed_edges_do_not_move(spark):
    """With bucketed storage, the product exchanges partial minima only."""
    from ccengine.plans.grand_hook import initial_state, neighbour_min
    from ccengine.scratch import drop, stage

    g = make(spark, *random_batch(seed=9, graphs=10))
    edges = stage(g.edges, "e", "dst", 4)
    state = stage(initial_state(g.vertices), "s", "id", 4)
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    try:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
        text = neighbour_min(edges, state, False)._jdf.queryExecution().executedPlan().toString()
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)
    assert text.count("Exchange hashpartitioning") == 1
    drop(edges)
    drop(state)
    want = union_find(*random_batch(seed=9, graphs=10))
    for method in (grand_hook, star_hook):  # above bucket_rows the number of buckets follows from the edges
        assert labels(method(g, with_options(bucket_rows=100)).labels) == want
    assert labels(grand_hook(g, with_options(buckets=4)).labels) == union_find(*random_batch(seed=9, graphs=10))


def test_sparse_rounds_push_and_states_are_freed(spark):
    """Late rounds of a graph that mostly rests take the sparse product, and no round's table is left behind."""
    import pathlib

    from ccengine.scratch import root

    here = pathlib.Path(root(spark).removeprefix("file://")) / "ccengine"
    g = make(spark, [(i, i + 1) for i in range(120)] + [(1000 + 2 * i, 1001 + 2 * i) for i in range(900)])
    before = set(here.iterdir()) if here.exists() else set()
    r = grand_hook(g)
    assert any(t["push"] for t in r.trace) and not r.trace[0]["push"]
    assert r.labels.where("id between 0 and 120 and component <> 0").count() == 0
    assert len(set(here.iterdir()) - before) == 1  # the last state, which the labels read
    before = set(here.iterdir())
    hot = grand_hook(g, with_options(hot_factor=0.5))
    assert hot.labels.exceptAll(r.labels).count() == 0 and len(set(here.iterdir()) - before) == 1


def test_long_path_needs_few_rounds(spark):
    edges = [(i, i + 1) for i in range(299)]
    g = make(spark, edges)
    r = grand_hook(g)
    assert r.rounds <= 12 and r.labels.where("component <> 0").count() == 0


def test_star_rounds_without_stars_only_hop(spark, monkeypatch):
    """On a path whose first hooks make one deep tree, later rounds write once and leave the edges alone; a small component beside it still retires."""
    from ccengine.plans import star_hook as sh

    written = []
    monkeypatch.setattr(sh, "settle", lambda df, cfg, stats, name="state", old=sh.settle: (written.append(name), old(df, cfg, stats, name))[1])
    path = [(i, i + 1) for i in range(64)]
    for edges, cfg in ((path, CCConfig()), ([*path, (101, 100), (200, 203), (203, 201)], with_options(prune_every=1)), (path, with_options(first_round="strict", hot_factor=1.0))):
        written.clear()
        r = star_hook(make(spark, edges), cfg)
        assert labels(r.labels) == union_find(edges, [])
        alone = [before["nonstars"] == before["active"] for before in r.trace[:-1]]
        assert sum(alone) >= 4 and [(t["cond_hooks"], t["uncond_hooks"]) for t, a in zip(r.trace[1:], alone, strict=True) if a] == [(0, 0)] * sum(alone)
        assert written.count("cond") == written.count("uncond") == r.rounds - sum(alone) and written.count("state") == r.rounds + 1


def test_every_core_has_a_bucket(spark):
    """Edges just above bucket_rows are not read by two tasks alone."""
    from ccengine.plans.loop import stored_edges
    from ccengine.scratch import drop

    edges, cfg, m = stored_edges(make(spark, [(i, i + 1) for i in range(60)]), with_options(bucket_rows=100))
    assert m == 120 and cfg.buckets == spark.sparkContext.defaultParallelism and edges.rdd.getNumPartitions() == cfg.buckets
    drop(edges)


def test_large_copy_groups_stay_together_without_caps(spark, tmp_path):
    """60 exact and 60 near copies of two texts, above every cap."""
    from ccengine.graphs import builders

    text = lambda c: [f"{c}{chr(97 + i // 26)}{chr(97 + i % 26)}" for i in range(120)]
    near = lambda i: [*text("n")[: i + 20], f"mark{i}", *text("n")[i + 21 :]]
    docs = [(i, " ".join(text("e"))) for i in range(60)] + [(100 + i, " ".join(near(i))) for i in range(60)] + [(200, " ".join(text("z")))]
    spark.createDataFrame(docs, "doc_id long, text string").write.parquet(str(tmp_path / "documents.parquet"))
    want = {i: 0 if i < 60 else 100 if i < 200 else 200 for i, _ in docs}
    g = builders.doc_jaccard(spark, str(tmp_path), max_df=None)
    assert {r.id: r.component for r in connected_components(g).labels.collect()} == want
    lines = {r.id: r.component for r in connected_components(builders.doc_lines(spark, str(tmp_path), None)).labels.collect()}
    assert all(lines[i] == 0 for i in range(60)) and lines[200] == 200
    terms = {r.id: r.component for r in connected_components(builders.doc_term(spark, str(tmp_path), None)).labels.collect()}
    assert len({terms[i] for i in range(60)}) == 1 and len({terms[100 + i] for i in range(60)}) == 1 and terms[0] != terms[100]
