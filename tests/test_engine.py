"""Linear algebra, lookups, sources, sinks, measures, clustering, streams, SQL; and the registered SQL oracles."""

from __future__ import annotations

import math

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from ccengine import clustering as mcl
from ccengine.functions import cost, metrics
from ccengine.graphs.builders import GRAPHS, cosine_pairs, hyperplane_pairs, load_table
from ccengine.operators import linalg as la
from ccengine.operators.graph import assign_vertex_ids, graph_from_edges
from ccengine.operators.lookup import gather, requests_per_owner
from ccengine.plans.facade import connected_components
from ccengine.sources import sinks
from ccengine.sources.tables import read_edges
from tools_compare import TABLES, canon


def rows(df):
    return sorted(map(tuple, df.collect()))


def vec(spark, items):
    return spark.createDataFrame(list(items), "id long, val long")


def test_vectors_and_masks(spark):
    a = spark.createDataFrame([(0, 1), (1, 0), (1, 2), (2, 1), (2, 3), (3, 2)], "row long, col long")
    x = vec(spark, [(0, 5), (2, 3), (3, 9)])
    assert rows(la.mxv(a, x)) == [(1, 3), (2, 9), (3, 3)]
    assert rows(la.mxv(a, x, la.SECOND_MAX)) == [(1, 5), (2, 9), (3, 3)]
    m = vec(spark, [(1, 0)])
    for mode in ("pre", "post"):
        assert rows(la.mxv(a, x, mask=m, mask_mode=mode)) == [(1, 3)]
        assert rows(la.mxv(a, x, mask=m, complement=True, mask_mode=mode)) == [(2, 9), (3, 3)]
    assert rows(la.mxv(a, x, accum="min", out=x)) == [(0, 5), (1, 3), (2, 3), (3, 3)]
    assert rows(la.extract(x, vec(spark, [(7, 2), (8, 1), (9, 0)]))) == [(7, 3), (9, 5)]
    assert rows(la.assign(x, vec(spark, [(1, 0), (2, 0), (3, 4)]), vec(spark, [(1, 4), (2, 6), (3, 1)]))) == [(0, 4), (2, 3), (3, 9), (4, 1)]
    assert rows(la.assign_scalar(x, 1, vec(spark, [(2, 0), (5, 0)]))) == [(0, 5), (2, 1), (3, 9), (5, 1)]
    y = vec(spark, [(0, 7), (3, 2), (4, 4)])
    assert rows(la.ewise_mult(x, y)) == [(0, 5), (3, 2)]
    assert rows(la.ewise_mult(x, y, "second")) == [(0, 7), (3, 2)]
    assert rows(la.ewise_add(x, y)) == [(0, 5), (2, 3), (3, 2), (4, 4)]
    assert rows(la.reduce(x)) == [(17,)] and rows(la.nvals(x)) == [(3,)]
    empty = vec(spark, [])
    assert rows(la.mxv(a, empty)) == [] and rows(la.ewise_add(empty, x)) == rows(x)
    assert la.choose_mxv(0.01, 0.5) == "push" and la.choose_mxv(0.01, 3) == "pull"


def test_gather_gives_the_same_rows_in_every_mode(spark):
    keys = spark.createDataFrame([(i, 0 if i % 3 else i) for i in range(200)], "id long, p long")
    values = spark.range(200).select("id", (F.col("id") * 10).alias("val"))
    want = rows(gather(keys, "p", values, "v"))
    assert len(want) == 200
    for mode in ({"dedupe": True}, {"hot_factor": 0.5}, {"hot_factor": 0.5, "dedupe": True, "max_hot": 1}):
        assert rows(gather(keys, "p", values, "v", **mode)) == want
    asked = [0 if i % 3 else i for i in range(200)]
    for kind, own in (("block", lambda x: x * 4 // 200), ("cyclic", lambda x: x % 4)):
        want = {o: sum(own(x) == o for x in asked) for o in range(4)}
        assert dict(rows(requests_per_owner(keys, "p", 200, 4, kind))) == want


def test_ids_are_dense_and_repeatable(spark):
    keys = spark.createDataFrame([("b",), ("a",), ("a",), (None,), ("c",)], "k string")
    a, b = rows(assign_vertex_ids(keys, "k")), rows(assign_vertex_ids(keys.repartition(7), "k"))
    assert a == b and sorted(i for _, i in a) == [0, 1, 2]


def test_edge_files(spark, tmp_path):
    (tmp_path / "a.tsv").write_text("1\t2\n2\t3\n")
    (tmp_path / "a.csv").write_text("%x\n1,2\n2,3\n")
    (tmp_path / "a.txt").write_text("% note\n1 2\n2   3\n")
    (tmp_path / "a.mtx").write_text("%%MatrixMarket matrix coordinate pattern symmetric\n% c\n3 3 2\n2 1\n3 2\n")
    (tmp_path / "a.json").write_text('{"src":1,"dst":2}\n{"src":2,"dst":3}\n')
    for kind, name in (("tsv", "a.tsv"), ("csv", "a.csv"), ("text", "a.txt"), ("json", "a.json")):
        assert rows(read_edges(spark, str(tmp_path / name), kind)) == [(1, 2), (2, 3)], kind
    assert rows(read_edges(spark, str(tmp_path / "a.mtx"), "mtx")) == [(1, 0), (2, 1)]
    for head, a, b in (("real general", "2 1 0.5", "3 2 -1e-3"), ("complex general", "2 1 1 0", "3 2 0 1")):
        (tmp_path / "v.mtx").write_text(f"%%MatrixMarket matrix coordinate {head}\n%\n\n3 3 2\n{a}\n{b}\n")
        assert rows(read_edges(spark, str(tmp_path / "v.mtx"), "mtx")) == [(1, 0), (2, 1)]
    (tmp_path / "m").mkdir()
    for k in (2, 3):  # two files, each with a size line; an entry that reads like one
        (tmp_path / "m" / f"{k}.mtx").write_text(f"%%MatrixMarket matrix coordinate integer general\n{k} {k} 2\n{k} {k} 2\n1 2 7\n")
    assert rows(read_edges(spark, str(tmp_path / "m"), "mtx")) == [(0, 1), (0, 1), (1, 1), (2, 2)]
    df = spark.createDataFrame([(1, 2)], "src long, dst long")
    for kind in ("parquet", "orc"):
        df.write.format(kind).save(str(tmp_path / kind))
        assert rows(read_edges(spark, str(tmp_path / kind), kind)) == [(1, 2)]
    with pytest.raises(ValueError):
        read_edges(spark, "x", "xml")
    lab = connected_components(graph_from_edges(df), "grand_hook")
    sinks.write_labels(lab.labels, str(tmp_path / "labels"))
    assert rows(spark.read.parquet(str(tmp_path / "labels"))) == [(1, 1), (2, 1)]
    sinks.write_labels(lab.labels, "", format="noop")
    sinks.write_trace(spark, lab.trace, str(tmp_path / "trace"))
    assert spark.read.json(str(tmp_path / "trace")).count() == lab.rounds
    sinks.write_by_size_class(lab.labels, str(tmp_path / "classes"))
    g = sinks.save_graph(graph_from_edges(df), "saved_graph_test", 2)
    assert g.edges.count() == 2
    spark.sql("DROP TABLE saved_graph_test_edges")
    spark.sql("DROP TABLE saved_graph_test_vertices")


def test_costs(spark):
    at = lambda c: spark.range(1).select(c.alias("c")).first().c
    m, n, p, a, b = 1000.0, 64.0, 16.0, 3.0, 2.0
    grid = m / p + b * (n / 4) * (3 / 4 + 2) + a * (4 + 2)
    assert math.isclose(at(cost.cost_spmv(m, n, p, a, b)), grid)
    assert math.isclose(at(cost.cost_spmspv(m, n, p, 1, 1, a, b)), grid + b * (n / 4) * (3 / 4 + 2))
    assert at(cost.cost_spmspv(m, n, p, 0.1, 9, a, b)) == at(cost.cost_spmspv(m, n, p, 0.1, 1, a, b))
    assert math.isclose(at(cost.cost_assign(2 * n, p, 0, b)), 2 * at(cost.cost_assign(n, p, 0, b)))
    assert math.isclose(at(cost.cost_star_total(m, n, p, a, b)), m * 6 / p + b * n * 6 * 2 / 4 + a * 15 * 6)
    assert math.isclose(at(cost.cost_grand_total(m, n, p, a, b)), m * n / p + b * n * n * 2 / 4 + a * 15 * n)


def test_reports(spark):
    t = [{"round": 1, "ms": 5}, {"round": 2, "ms": 7}]
    f = metrics.trace_frame(spark, t, graph="g", method="m")
    assert metrics.trace_report(f).where("graph is null").first().ms == 12
    s = spark.createDataFrame([(4.0, 2.0), (9.0, 3.0)], "slow double, fast double")
    assert tuple(metrics.speedup(s).first()) == (2.5, 2.0, 3.0)
    assert metrics.exchange_report(spark.range(9).groupBy(F.col("id") % 3).count())["Exchange hashpartitioning"] >= 1
    assert metrics.graph_bytes(spark.range(9)) > 0


def test_markov_clustering(spark):
    """Two cliques with one weak edge fall apart."""
    e = [(a, b, 1.0) for k in (0, 10) for a in range(k, k + 4) for b in range(a + 1, k + 4)] + [(3, 10, 0.05)]
    v = spark.createDataFrame([(i,) for i in [*range(4), *range(10, 14), 99]], "id long")
    lab, trace = mcl.markov_cluster(v, spark.createDataFrame(e, "src long, dst long, weight double"))
    got = {r.id: r.component for r in lab.collect()}
    assert got == {**dict.fromkeys(range(4), 0), **dict.fromkeys(range(10, 14), 10), 99: 99}
    assert trace[-1]["change"] <= 1e-6


@pytest.mark.parametrize("most", [1, 4_000_000])
def test_markov_products_add_up_in_blocks_of_columns(spark, monkeypatch, most):
    """Products, and columns done to in the same step, however many blocks; no row of the plan stands for a single product."""
    monkeypatch.setattr(mcl, "BLOCK_ENTRIES", most)
    rng = np.random.default_rng(3)
    dense = np.where(rng.random((40, 40)) < 0.1, rng.random((40, 40)), 0.0)
    dense[np.arange(40), np.arange(40)] = 1.0
    rows = [(int(i) * 7, int(j) * 7, float(dense[i, j])) for i, j in zip(*np.nonzero(dense), strict=True)]
    m = spark.createDataFrame(rows, "row long, col long, val double")
    want = dense @ dense
    for then in ((), (mcl.inflated(),), (mcl.inflated(), mcl.pruned(0.1))):
        if then:
            want = want * want if len(then) == 1 else want
            want = want / want.sum(axis=0)
        if len(then) == 2:
            want = np.where((want >= 0.1) | (want == want.max(axis=0)), want, 0.0)
            want = want / want.sum(axis=0)
        got = {(r.row // 7, r.col // 7): r.val for r in mcl.expand(m, 2, *then).collect()}
        assert set(got) == set(zip(*map(np.ndarray.tolist, np.nonzero(want)), strict=True))
        assert all(abs(v - want[k]) < 1e-12 for k, v in got.items())
    cubed = {(r.row // 7, r.col // 7): r.val for r in mcl.expand(m, 3).collect()}
    assert all(abs(v - (dense @ dense @ dense)[k]) < 1e-12 for k, v in cubed.items())


def test_hyperplanes_find_most_close_pairs(spark, sf):
    v = load_table(spark, sf, "embeddings")
    want = GRAPHS["emb_cos04"](spark, sf).edges.count() / 2
    assert hyperplane_pairs(v, 0.4).count() >= 0.9 * want
    with pytest.raises(ValueError):
        cosine_pairs(v, 0.4, max_rows=100)


def test_cosines_of_many_vectors_and_of_odd_ones(spark):
    """More vectors than were once refused; the pairs are those of a plain loop, nulls and unlike lengths have none."""
    unit = [F.sin(F.xxhash64("id", F.lit(k)) % 100_000).cast("float") for k in range(12)]
    many = spark.range(20_500).select((F.col("id") % 20_400).alias("id")).select(F.col("id").alias("vec_id"), F.array(*unit).alias("embedding"))
    e = {r.vec_id: list(map(float, r.embedding)) for r in many.collect()}
    got = cosine_pairs(many.dropDuplicates(["vec_id"]), 8.5).collect()
    x = np.array([e[i] for i in range(20_400)])
    want = {(a + lo, b) for lo in range(0, 20_400, 2_000) for a, b in np.argwhere(x[lo : lo + 2_000] @ x.T >= 8.5).tolist() if a + lo < b}
    assert want and {(r.x, r.y) for r in got} == want and len(got) == len(want)
    assert all(r.cos == sum((a * b for a, b in zip(e[r.x], e[r.y], strict=True)), 0.0) for r in got)
    odd = [(1, [1.0, 0.0]), (2, [1.0, 0.0]), (3, [1.0, None]), (4, None), (5, [1.0]), (6, [1.0]), (None, [1.0, 0.0]), (2, [0.6, 0.8]), (7, [])]
    assert rows(cosine_pairs(spark.createDataFrame(odd, "vec_id long, embedding array<float>"), 0.5).select("x", "y", F.round("cos", 4))) == [(1, 2, 0.6), (1, 2, 1.0), (5, 6, 1.0)]


def test_shingles_of_document_pairs_move_once(spark, sf, tmp_path):
    from ccengine.graphs import builders

    n = builders.hashed_sets(load_table(spark, sf, "documents")).select(F.sum(F.size("a"))).first()[0]
    _, stages = metrics.run_volume(spark, lambda: builders.doc_jaccard(spark, sf).edges.count())
    assert metrics.volume_total(stages)["shuffle_rows"] < 2 * n
    odd = [(1, "a b c d e"), (1, "b  c d e F\nf"), (2, "a b c d"), (None, "a b c d e"), (3, None), (4, " A b c d e "), (5, "b c d e f f")]
    docs = spark.createDataFrame(odd, "doc_id long, text string")
    plain = builders.shingle_sets(docs).where("doc_id is not null").select("doc_id", F.xxhash64("s").alias("s")).distinct()
    assert rows(builders.hashed_sets(docs).select("doc_id", F.explode("a").alias("s"))) == rows(plain)
    docs.write.parquet(str(tmp_path / "documents.parquet"))
    assert rows(connected_components(builders.doc_jaccard(spark, str(tmp_path))).labels) == [(1, 1), (2, 2), (3, 3), (4, 4), (5, 1)]


def test_streams(spark, sf, tmp_path):
    from ccengine.streaming.incremental import IncrementalComponents, follow, previous_event_edges, windowed_components

    sink = IncrementalComponents(spark)
    for k, batch in enumerate([[(1, 2)], [(3, 4), (5, None)], [(2, 3)], [(2, 3)]]):
        sink(spark.createDataFrame(batch, "src long, dst long"), k)
    want = [(1, 1), (2, 1), (3, 1), (4, 1), (5, 5)]
    assert rows(sink.labels()) == want
    sink(spark.createDataFrame([(2, 3)], "src long, dst long"), 3)  # a replayed batch
    assert rows(sink.labels()) == want
    ev = load_table(spark, sf, "events").select("event_id", "ts", "user_id")
    ev.write.parquet(str(tmp_path / "ev"))
    stream = spark.readStream.schema(ev.schema).parquet(str(tmp_path / "ev"))
    got = follow(previous_event_edges(stream), IncrementalComponents(spark))
    assert rows(got) == rows(connected_components(GRAPHS["event_user_chain"](spark, sf), "grand_hook").labels)
    timed = spark.createDataFrame([("2024-01-01 00:10:00", 1, 2), ("2024-01-01 01:10:00", 2, 3)], "ts string, src long, dst long").withColumn("ts", F.col("ts").cast("timestamp"))
    w = windowed_components(timed, "ts", "1 hour")
    assert sorted((r.id, r.component) for r in w.collect()) == [(1, 1), (2, 1), (2, 2), (3, 2)]


def test_sql_functions(spark):
    from ccengine.sqlapi import register_sql

    register_sql(spark)
    assert rows(spark.sql("SELECT * FROM clique_edges(array(3, 1, 2))")) == [(1, 2), (1, 3), (2, 3)]


FAST = [q for q in entry.engine.ORACLES if not any(x in q for x in ("doc_term", "jaccard", "emb_cos03"))]


@pytest.mark.parametrize("name", FAST[:: max(1, len(FAST) // 40)])
def test_registered_queries_match_their_sql(spark, sf, name):
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    got, want = entry.engine.QUERIES[name](spark, sf).toPandas(), con.sql(entry.engine.ORACLES[name]).df()
    assert canon(got) == canon(want)


@pytest.mark.parametrize("graph", ["order_part_q50", "customer_block", "emb_cos04"])
def test_graphs_that_break_an_unguarded_first_round(spark, graph):
    """Where the literal reading of the retirement lemma is known to fail, at the larger size."""
    d = "/root/testdata/sf0.1" if graph != "emb_cos04" else "/root/testdata/sf0.01"
    g = GRAPHS[graph](spark, d)
    a, b = connected_components(g, "star_hook"), connected_components(g, "grand_hook")
    from ccengine.operators.forest import partition_diff

    assert partition_diff(a.labels, b.labels).count() == 0


def test_entry(spark):
    assert entry.entry(spark).count() > 0


def test_volumes_of_a_plan_and_a_run(spark):
    e = spark.range(1000).select((F.col("id") % 10).alias("k"), "id").repartition(4)
    seen = metrics.exchange_volume(e.groupBy("k").agg(F.max("id")))
    wide = [x for x in seen if x["exchange"] == "shuffle"]
    assert len(wide) == 2 and sorted(x["rows"] for x in wide)[1] == 1000 and all(x["bytes"] > 0 and x["words"] == x["bytes"] // 8 and x["messages"] >= 4 for x in wide)
    result, stages = metrics.run_volume(spark, lambda: connected_components(graph_from_edges(spark.createDataFrame([(i, i + 1) for i in range(50)], "src long, dst long"))).labels.count())
    total = metrics.volume_total(stages)
    assert result == 51 and total["stages"] == len(stages) > 0 and total["shuffle_rows"] >= 100 and total["shuffle_bytes"] > 0
