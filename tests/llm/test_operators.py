"""The ten operators against plain Python on the small tables and on hand-made traps."""

from __future__ import annotations

import hashlib
import itertools
import math
import random
import zlib
from collections import defaultdict

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from ccengine.llm import bm25_search, license_templates, line_chunks, line_frequency, nbest_pieces, poisson_mix, queries, simhash, superkmers, uniform_shards, warc_chunks
from tests.llm import brute
from tools_compare import canon

LONG = " ".join(f"w{i % 977}x{i % 31}" for i in range(6000))
PASSAGE = " ".join(f"p{i}" for i in range(60))
TRAPS = [
    (1, None, "s0", 0), (2, "", "s0", 1), (3, "   \n\t ", None, 2), (4, "one", "s1", 3),
    (5, LONG, "s1", 4), (6, LONG, "s2", 5), (7, LONG + " tail", "s2", 6),
    (8, "a " * 200, "s3", 7), (9, "Released under the MIT License.\nApache License, Version 2.0\nCC BY-NC", "s3", 8),
    (10, f"before one {PASSAGE} after one", "s3", 9), (11, f"other words here {PASSAGE} and more", "s0", 10),
    (12, "naïve ▁ mark  two spaces\x0bvertical 日本語 😀", "s0", 11), (13, "x y z " * 40, "s1", 12), (None, "no id here at all", "s1", 13),
    (14, "dup row", "s1", 14), (14, "dup row", "s1", 14),
]


@pytest.fixture(scope="module")
def traps(spark):
    """Nulls, empty and long texts, repeats, an id twice, and columns whose names the operators use themselves."""
    rows = [(i, t, s, n, n, "c") for i, t, s, n in TRAPS]
    return spark.createDataFrame(rows, "doc_id long, text string, source string, shard long, n_lines long, copy_no string")


@pytest.fixture(scope="module")
def unique(traps):
    return traps.where("doc_id is not null and doc_id <> 14")


#: Names that operators use inside or add; as input columns they must change nothing.
CLASHES = """_0 _1 _2 _t _total _gone whole cuts t a z cut total gone start count mins weight bucket n s hot slot cell order _start _cell _order
    ids score alternatives decoded license _row _key _id _lines _cut _keep _a _z _s _h _host _k _c _doc _rid _gone_ _copies n_words kept base_failed
    _src _rate _parts _cdf _u _n shuffle_key n_copies n_removed n_removed_lines hash fp words doc x terms tf len q rank _i _j _x _p _q _hash path key id group""".split()


@pytest.fixture(scope="module")
def clashing(traps):
    """The traps with a column of each of those names."""
    return traps.select("*", *[F.lit(n).alias(c) for n, c in enumerate(CLASHES)])


def test_columns_of_any_name(spark, traps, clashing):
    """Every operator that keeps its input's columns gives their values back, and what it adds is what it adds without them."""
    operators = {
        "op1": license_templates.scan_documents, "op2": line_chunks.remove_repeats, "op2 passages": line_chunks.remove_passages, "op3": simhash.keep_one, "op4": nbest_pieces.segment,
        "op5": uniform_shards.stage_first, "op7": line_frequency.judge, "op7 filter": line_frequency.filter_documents, "op8": poisson_mix.mix, "op10": superkmers.remove_repeats,
    }
    n = len(traps.columns)
    for name, f in operators.items():
        slim, wide = f(traps), f(clashing)
        assert wide.columns[: n + len(CLASHES)] == clashing.columns and len({c.lower() for c in wide.columns}) == len(wide.columns), name
        assert len(wide.columns) - len(CLASHES) == len(slim.columns), name
        rows = [tuple(r) for r in wide.collect()]
        assert all(r[n : n + len(CLASHES)] == tuple(range(len(CLASHES))) for r in rows), name
        if name not in ("op5",):  # its order is that of the partitions
            assert sorted(map(repr, (r[:n] + r[n + len(CLASHES) :] for r in rows))) == sorted(map(repr, map(tuple, slim.collect()))), name
    ids = clashing.where("doc_id is not null").withColumnsRenamed({"id": "page"})
    assert simhash.near_components(clashing).count() == len(TRAPS) and bm25_search.search(ids, "doc % 2 = 0").count() == bm25_search.search(traps.where("doc_id is not null"), "doc % 2 = 0").count()
    pages = clashing.select(F.col("doc_id").alias("page_id"), F.col("source").alias("url"), F.col("text").alias("html"), *[c for c in CLASHES])
    assert warc_chunks.read_records(warc_chunks.write_archives(pages)).count() == len(TRAPS)


@pytest.fixture(scope="module")
def documents(spark, sf):
    return [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]


def texts(df):
    return [(r.doc_id, r.text) for r in df.collect()]


def oracle(sql, sf="/root/testdata/sf0.001", **tables):
    con = duckdb.connect()
    con.sql(f"CREATE VIEW documents AS SELECT * FROM '{sf}/documents.parquet'")
    for name, frame in tables.items():
        con.register("given", frame.toPandas())
        con.sql(f"CREATE OR REPLACE TABLE {name}_t AS SELECT * FROM given")
        con.sql(f"CREATE OR REPLACE VIEW {name} AS SELECT * FROM {name}_t")
    return con.sql(sql).df()


@pytest.mark.parametrize("name", queries.oracle_sql())
def test_queries_match_sql(spark, sf, name):
    assert canon(queries.queries()[name](spark, sf).toPandas()) == canon(oracle(queries.oracle_sql()[name]))


# 1 -------------------------------------------------------------------------------------------


def test_licenses(spark, sf, documents, traps):
    got = {r.doc_id: (r.n_words, r.n_base, r.first_word, r.last_word, r.base_labels) for r in queries.queries()["op1_license_templates"](spark, sf).collect()}
    assert got == {i: brute.licenses(t) for i, t in documents}
    rows = license_templates.scan_documents(traps).collect()
    for r in rows:
        n, at, a, z, base = brute.licenses(r.text)
        x = r.license
        assert (x.n_words, x.n_base, x.first_word, x.last_word, x.base_labels) == (n, at, a, z, base)
        assert 0 <= x.score <= 1 and set(filter(None, base.split(","))) <= set(x.labels.split(","))
    assert license_templates.scan_documents(traps.limit(0)).count() == 0


def test_template_markup():
    t = "start <<beginOptional>>very <<beginOptional>>much <<endOptional>><<endOptional>>alpha <<var;name=x;words=1-3>> omega end"
    a = license_templates.compile_template("t", t)
    scan = lambda s: license_templates.scan_text(s.encode(), [a], {})[7]
    for good in ("start alpha q omega end", "start very alpha q q q omega end", "Start, very much: Alpha q omega END."):
        assert scan(f"x y {good} z"), good
    for bad in ("start alpha omega end", "start much alpha q omega end", "start alpha q q q q omega end", "start alpha q omega", "start alfa q omega end"):
        assert not scan(bad), bad
    assert [m["first"] for m in scan("start alpha q omega end then start very alpha q omega end")] == [0, 6]
    for broken in ("<<beginOptional>>x", "<<beginOptional>>x<<endOptional>>"):
        with pytest.raises(ValueError):
            license_templates.compile_template("t", broken)


def spelt(parts, full):
    """Words of a parsed template, with or without what may be left out; True marks words that must stand."""
    out = []
    for p in parts:
        if isinstance(p, str):
            out.append((p, True))
        elif isinstance(p, list):
            out += [(w, False) for w, _ in spelt(p, full)] if full else []
        else:
            out += [(f"any{n}", False) for n in range(p[1] if full else p[0])]
    return out


def test_whole_wordings_and_one_word_off():
    """Every template is found in its own wording, with and without its optional regions, and not if any mandatory word is another."""
    automata = {n: license_templates.compile_template(*t) for n, t in enumerate(license_templates.TEMPLATES)}
    every = list(automata.values())
    found = lambda words, a: license_templates.scan_text(" ".join(words).encode(), a, {})[5].split(",")
    long = {}
    for n, (label, source) in enumerate(license_templates.TEMPLATES):
        for full in (True, False):
            words = spelt(brute.parsed(source), full)
            text = [w for w, _ in words]
            assert label in found(["before", *text, "after"], every), label
            for at in [i for i, (_, must) in enumerate(words) if must]:
                assert found([*text[:at], "zzz", *text[at + 1 :]], [automata[n]]) == [""], (label, text[at])
        long[label, n] = len(text)
    for name, least in {"mit": 150, "isc": 100, "bsd-2-clause": 170, "bsd-3-clause": 200, "apache-2": 80, "zlib": 120, "unlicense": 180}.items():
        assert max(v for (label, _), v in long.items() if label == name) >= least
    two, three = (" ".join(w for w, _ in spelt(brute.parsed(dict(license_templates.TEMPLATES)[x]), False)) for x in ("bsd-2-clause", "bsd-3-clause"))
    assert found([two], every) == ["bsd-2-clause"] and found([three], every) == ["bsd-3-clause"]


def test_license_labels_against_plain_matching(spark, sf, documents):
    """labels and score of a table and of made-up texts, by trying every template at every word."""
    pairs = [(label, brute.parsed(t)) for label, t in license_templates.TEMPLATES]
    r = random.Random(7)
    made = []
    for n in range(60):
        words = []
        for _ in range(r.randint(1, 4)):
            mine = [w for w, _ in spelt(r.choice(pairs)[1], r.random() < 0.5)]
            if r.random() < 0.3:
                mine[r.randrange(len(mine))] = "other"
            words += [*[f"x{r.randrange(9)}" for _ in range(r.randint(0, 5))], *mine[: r.choice((len(mine), r.randint(1, len(mine))))]]
        made.append((10**6 + n, " ".join(words)))
    got = {x.doc_id: x.license for x in license_templates.scan_documents(spark.createDataFrame([*documents, *made], "doc_id long, text string")).collect()}
    for i, t in [*documents, *made]:
        labels, score = brute.templates(t, pairs)
        assert got[i].labels == labels and abs(got[i].score - score) < 1e-12, i
    assert {x for _, t in made for x in got[_].labels.split(",")} > {"mit", "gpl"}


# 2 -------------------------------------------------------------------------------------------


def test_line_chunks_traps(spark, traps):
    out = line_chunks.remove_repeats(traps)
    assert out.columns == [*traps.columns, "_n_lines", "n_removed_lines"] and out.count() == len(TRAPS)
    assert line_chunks.remove_repeats(traps.limit(0)).count() == 0
    block = "\n".join(f"line {i} of a passage that is shared by documents" for i in range(30))
    docs = spark.createDataFrame([(1, f"top\n{block}\nend one"), (2, f"{block}"), (3, f"a\nb\nc\n{block}\nlast"), (4, None)], "doc_id long, text string")
    got = {r.doc_id: r for r in line_chunks.remove_repeats(docs).collect()}
    want = oracle(line_chunks.ORACLE, documents=docs.where("text is not null"))
    assert {(r.doc_id, r.n_lines, r.n_removed_lines) for r in got.values() if r.doc_id != 4} == {(a, b, c) for a, b, c in zip(want.doc_id, want.n_lines, want.n_removed_lines, strict=True)}
    assert got[1].n_removed_lines == 0 and got[2].n_removed_lines >= 15 and got[3].n_removed_lines >= 15 and got[4].text is None
    assert got[3].text.startswith("a\nb\nc") and got[3].text.endswith("last")


def test_short_shared_passages_go(spark, sf, traps):
    """Passages of 2 to 5 lines between private lines, whatever their hashes."""
    said = {n: [f"passage of {n} lines, its line {i}, told again" for i in range(n)] for n in (2, 3, 4, 5)}
    docs = [(10 * n + k, "\n".join([f"own start {n} {k}", *lines, f"own end {n} {k}"])) for n, lines in said.items() for k in range(4)]
    docs += [(1, "x\nx\nx"), (2, "one line alone that is long enough to count\nprivate"), (3, "one line alone that is long enough to count\nother"), (4, None)]
    got = {r.doc_id: r for r in line_chunks.remove_passages(spark.createDataFrame(docs, "doc_id long, text string")).collect()}
    for n in said:
        assert got[10 * n].n_removed_lines == 0
        assert all(got[10 * n + k].text == f"own start {n} {k}\nown end {n} {k}" for k in (1, 2, 3))
    assert [got[i].n_removed_lines for i in (1, 2, 3, 4)] == [0, 0, 0, 0] and got[4].text is None
    table = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text")
    rows = texts(table)
    want = brute.passages(rows)
    assert any(want.values())
    kept = {i: "\n".join(x for n, x in enumerate(t.split("\n")) if n not in set(want[i])) if want[i] else t for i, t in rows}
    out = line_chunks.remove_passages(table).collect()
    assert {r.doc_id: (r.text, r.n_removed_lines) for r in out} == {i: (kept[i], len(want[i])) for i in kept}
    assert {x for _, t in rows for x in t.split("\n")} <= {x for r in out for x in r.text.split("\n")}  # every line stays somewhere
    assert line_chunks.remove_passages(traps).count() == len(TRAPS) and line_chunks.remove_passages(traps.limit(0)).count() == 0
    plan = line_chunks.remove_passages(table)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan


def test_passages_by_chunks_first(spark, monkeypatch):
    """The pipeline's stage takes all that content-defined chunks take, one line and a blank one too, and pairs only of what they leave."""
    value = lambda x: int(hashlib.md5(x.encode()).hexdigest()[:6], 16)
    ends = lambda x: [i for i in range(len(x)) if (value(x[i]) + 257 * (value(x[i - 1]) if i else 0) + 257 * 257 * (value(x[i - 2]) if i > 1 else 0)) % 4 == 0]
    long, block = "one long line that stands in two documents, and a blank one", [f"line {i} of a passage that is shared by documents" for i in range(30)]
    tries = ([f"own {n}", f"mine {n}", f"start {n}", long, "", f"rest {n}"] for n in itertools.count())
    own = (x for x in tries if [i for i in ends(x) if 1 < i < 5] == [2, 4])
    first, second = next(own), next(own)
    docs = [(1, first), (2, second), (3, ["top", *block, "end one"]), (4, ["a", "b", "c", *block, "last"])]
    table = spark.createDataFrame([(i, "\n".join(x)) for i, x in docs], "doc_id long, text string")
    chunks = {r.doc_id: r.text for r in line_chunks.remove_repeats(table).collect()}
    assert chunks[1] == "\n".join(first) and chunks[2] == "\n".join([*second[:3], second[5]]) and len(chunks[4]) < 1000
    pairs, seen = line_chunks.line_pairs, []
    monkeypatch.setattr(line_chunks, "line_pairs", lambda *x: seen.append(pairs(*x)) or seen[-1])
    got = {r.doc_id: r.text for r in line_chunks.remove_passages(table).collect()}
    assert got == {**chunks, 4: "a\nb\nc\nlast"}
    left = {(r["_id"], r["_a"]) for r in seen[0].collect()}
    inside = {a for r in line_chunks.repeated_chunks(table).collect() if r["_id"] == 4 for a in range(r["_a"], r["_z"])}
    assert inside and {a for i, a in left if i == 4} == set(range(33)) - inside and {a for i, a in left if i == 3} == set(range(31))


def test_no_python_on_native_paths(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    for df in (line_chunks.remove_repeats(docs), line_frequency.judge(docs), line_frequency.filter_documents(docs), poisson_mix.mix(docs)):
        plan = df._jdf.queryExecution().executedPlan().toString()
        assert "Python" not in plan and "Arrow" not in plan and "Pandas" not in plan and "Cartesian" not in plan


# 3 -------------------------------------------------------------------------------------------


def test_covering_masks_cover():
    r = random.Random(1)
    for radius in (1, 2, 3, 5):
        masks = simhash.covering_masks(list(range(64)), radius)
        assert len(masks) == 2 ** (radius + 1) - 1
        for _ in range(500):
            diff = sum(1 << b for b in r.sample(range(64), r.randint(1, radius)))
            assert any(not diff & m for m in masks)
        left = [i for i in range(64) if not masks[0] >> i & 1]
        for m in simhash.covering_masks(left, radius):
            assert all(i in left for i in range(64) if m >> i & 1)


def test_simhash_components(spark, sf, documents, unique):
    got = {r.doc_id: (r.fingerprint, r.component_id) for r in queries.queries()["op3_simhash_covering"](spark, sf).collect()}
    assert got == brute.components(documents)
    c = simhash.near_components(unique)
    assert {r.doc_id: r.component_id for r in c.collect()} == {i: x for i, (_, x) in brute.components(texts(unique)).items()}


def test_simhash_buckets_that_must_be_cut(spark):
    """A ball of fingerprints around one word, with a bucket size far below it, still gives every link."""
    r = random.Random(2)
    centre = r.getrandbits(64)
    fps = {centre ^ sum(1 << b for b in r.sample(range(64), r.randint(0, 4))) for _ in range(400)} | {r.getrandbits(64) for _ in range(200)}
    signed = [x - (1 << 64) if x >> 63 else x for x in fps]
    prints = spark.createDataFrame([(x, [x]) for x in signed], "id long, words array<long>")
    for bucket in (4, 64, 1024):
        edges = [tuple(x) for x in simhash.near_links(prints, 1, 3, 3, bucket).collect()]
        assert bucket < 64 or len(set(edges)) < 40 * len(fps)
        assert _parts(signed, edges) == _parts(signed, [(a, b) for a, b in itertools.combinations(signed, 2) if ((a ^ b) & (2**64 - 1)).bit_count() <= 3])


def _parts(ids, edges):
    up = {i: i for i in ids}

    def find(x):
        while up[x] != x:
            up[x] = up[up[x]]
            x = up[x]
        return x

    for a, b in edges:
        x, y = find(a), find(b)
        up[max(x, y)] = min(x, y)
    return {i: find(i) for i in ids}


def test_keep_one(spark, traps):
    r = random.Random(3)
    base = [f"w{r.randrange(4000)}" for _ in range(400)]
    docs = [(1, " ".join(base)), (2, " ".join(base)), (3, " ".join([*base[:200], "other", *base[201:]])), (4, " ".join(f"v{r.randrange(4000)}" for _ in range(300))), (5, "short")]
    got = simhash.keep_one(spark.createDataFrame(docs, "doc_id long, text string"))
    assert sorted(x.doc_id for x in got.collect()) == [1, 4, 5]
    kept = simhash.keep_one(traps)
    assert kept.columns == traps.columns
    ids = [x.doc_id for x in kept.collect()]
    assert len(ids) == len(set(ids)) and {4, 14, None} <= set(ids) and 6 not in ids
    assert simhash.keep_one(traps.limit(0)).count() == 0


def test_keep_one_finds_pairs_that_no_table_joins(spark):
    """No table and no distance lets a pair through here; the shingle sets alone decide."""
    words = lambda c, n: [f"{c}{i}" for i in range(n)]
    docs = [(10 * p + j, " ".join([*words(f"p{p}x", 104), *words(f"p{p}y{j}", more)])) for p in range(20) for j, more in ((0, 0), (1, 21), (2, 30))]
    got = simhash.keep_one(spark.createDataFrame(docs, "doc_id long, text string"), accept=0, tables=1, first=1)
    assert sorted(r.doc_id for r in got.collect()) == sorted(x for p in range(20) for x in (10 * p, 10 * p + 2))  # 100 of 121 and 100 of 130 shingles


def test_near_dedup_exact_step_meets_at_rare_shingles(spark):
    """Sets with a passage in common are not joined pair by pair, and all pairs of groups at 0.8 or more are found."""
    rng = random.Random(5)
    passage = " ".join(f"c{i}" for i in range(40))
    texts = [f"{passage} " + " ".join(f"d{d}w{i}" for i in range(40)) for d in range(300)]
    base = [f"b{i}" for i in range(90)]
    for _ in range(40):  # near copies around the limit
        w = list(base[rng.randrange(6) : 90 - rng.randrange(6)])
        for _ in range(rng.randrange(4)):
            w[rng.randrange(len(w))] = f"r{rng.random()}"
        texts.append(" ".join(w))
    docs = spark.createDataFrame(list(enumerate(texts)), "fp long, text string")
    heads = docs.select("fp", simhash.prefixes(F.col("text"), 5, 0.8, simhash.commonness(docs, "text", 5)).alias("set"))
    groups = docs.select("fp", F.col("fp").alias("group"))
    passages = docs.where("fp < 300").select("fp")
    assert simhash.meetings(groups.join(passages, "fp"), heads, 0.8).count() < 300
    sets = [{tuple(w[i : i + 5]) for i in range(len(w) - 4)} for w in map(str.split, texts)]
    want = {(y, x) for x, y in itertools.combinations(range(len(texts)), 2) if len(sets[x] & sets[y]) / len(sets[x] | sets[y]) >= 0.8}
    got = {tuple(x) for x in simhash.missed_links(groups, heads, 0.8).collect()}
    assert len(want) > 50 and want <= got and len(got) < 780


def test_keep_one_loses_no_text_without_an_id_of_its_own(spark):
    """Rows without an id, or that share one, are other documents if their texts are; repeated rows are not."""
    text = lambda c: " ".join(f"{c}{i}" for i in range(50))
    docs = [(None, text("a")), (None, text("b")), (None, text("a")), (None, None), (None, ""), (3, text("c")), (3, text("d")), (3, text("c")), (4, text("c")), (5, text("b"))]
    got = sorted(map(repr, map(tuple, simhash.keep_one(spark.createDataFrame(docs, "doc_id long, text string")).collect())))
    assert len(got) == 5
    assert {repr(x) for x in ((None, text("a")), (3, text("c")), (3, text("d")), (5, text("b")))} <= set(got)
    assert len(set(got) & {repr((None, None)), repr((None, ""))}) == 1


def test_near_copies_at_the_threshold(spark):
    """Pairs a little above a Jaccard of 0.8 go, pairs a little below stay, and of a large group of near copies one stays."""
    r = random.Random(4)
    docs, above, below = [], [], []
    for n in range(240):
        base = [f"w{r.randrange(9000)}" for _ in range(300)]
        near = list(base)
        for i in range(7, 300, 300 // (6 if n % 2 else 8)):
            near[i] = f"other{n}x{i}"
        a, b = " ".join(base), " ".join(near)
        s = brute.jaccard(a, b)
        assert 0.80 <= s < 0.85 if n % 2 else 0.70 <= s < 0.80
        docs += [(2 * n, a), (2 * n + 1, b)]
        (above if n % 2 else below).append(2 * n + 1)
    base = [f"w{r.randrange(9000)}" for _ in range(300)]
    docs += [(1000 + n, " ".join([*base[: n + 20], f"mark{n}", *base[n + 21 :]])) for n in range(200)]
    table = spark.createDataFrame(docs, "doc_id long, text string")
    kept = {x.doc_id for x in simhash.keep_one(table).collect()}
    for other in ({"first": 192}, {"first": 8}, {"crowd": 16}):  # one pass; most tables in the second; crowded buckets dealt out
        assert {x.doc_id for x in simhash.keep_one(table, **other).collect()} == kept, other
    assert {2 * n for n in range(240)} <= kept and set(below) <= kept
    assert len(set(above) & kept) <= 0.1 * len(above)
    assert {i for i in kept if i >= 1000} == {1000}


# 4 -------------------------------------------------------------------------------------------


@pytest.fixture(scope="module")
def vocabulary():
    return nbest_pieces.load_vocabulary()


def every(word, v):
    ends = nbest_pieces.lattice(word, v)

    def go(j):
        return [(0.0, ())] if j == 0 else [(a + s, x + ids) for i, s, ids in ends[j] for a, x in go(i)]

    return sorted(go(len(word)), key=lambda x: -x[0])


def test_n_best_of_words_and_texts(vocabulary):
    import re

    v = vocabulary
    for word in ("▁the", "▁hello", "▁inesea.", "▁", "▁▁▁x", "é日", "aaaaaaa", "▁don't"):
        want = every(word, v)
        for n in (1, 2, 5):
            assert [s for s, _ in nbest_pieces.n_best(word, v, n)] == [s for s, _ in want[:n]]
        ids, s, gap = nbest_pieces.best_two(word, v)
        assert (s, ids) in want and s == want[0][0] and gap == (want[0][0] - want[1][0] if len(want) > 1 else math.inf)
    for text in ("the cat", "a b c", "on on on", "x\ny"):
        parts = re.findall(v.split, "▁" + text.replace(" ", "▁"))
        want = sorted((sum(x[0] for x in c) for c in itertools.product(*[every(p, v) for p in parts])), reverse=True)
        for n in (2, 4, 6):
            best, score, rest = nbest_pieces.encode(text, nbest_pieces.Words(v, n), re.compile(v.split))
            assert [score, *[s for s, _ in rest]] == want[:n]
            ids = np.frombuffer(best, np.int32).tolist()
            lists = [ids, *[nbest_pieces.with_edits(ids, e) for _, e in rest]]
            assert len({tuple(x) for x in lists}) == len(lists)
            assert all(nbest_pieces.decode(x, v.surface) == text for x in lists)


def test_pieces_round_trip(spark, sf, traps):
    rows = queries.queries()["op4_nbest_pieces"](spark, sf).collect()
    assert len(rows) == spark.read.parquet(f"{sf}/documents.parquet").count() and all(r.round_trip for r in rows)
    assert all(r.best_score >= max(r.other_scores, default=-math.inf) for r in rows)
    out = nbest_pieces.segment(traps, remembered=5)
    assert all((r.text or "") == r.decoded for r in out.collect())
    assert nbest_pieces.segment(traps.limit(0)).count() == 0
    wide = nbest_pieces.segment(traps.withColumn("IDS", F.lit(1)))
    assert wide.columns == [*traps.columns, "IDS", "_ids", "score", "alternatives", "decoded"] and wide.count() == len(TRAPS)


def test_pieces_agree_with_the_library_on_decoding(spark, sf, vocabulary):
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=nbest_pieces.MODEL)
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").limit(20)
    for r in nbest_pieces.segment(docs).collect():
        assert sp.decode(r.ids) == r.text and nbest_pieces.decode(sp.encode(r.text), vocabulary.surface) == r.text


def test_pieces_against_whole_text_search(spark, sf, documents, vocabulary):
    """Best ids and the three best scores of a table's texts, by a search that knows nothing of words."""
    v = vocabulary
    pieces = {p: x for p, x in v.prefixes.items() if x}
    some = [(i, t) for i, t in documents if len(t or "") <= 1500] + [(10**6, "a \u2581b  c"), (10**6 + 1, "\u65e5\u672c \u00e9\n\nx \U0001f600."), (10**6 + 2, " lead, and trail "), (10**6 + 3, None)]
    rows = {r.doc_id: r for r in nbest_pieces.segment(spark.createDataFrame(some, "doc_id long, text string")).collect()}
    assert len(some) > 50
    for i, t in some:
        want = brute.k_best(t, pieces, v.byte_ids, v.byte_score, 3)
        r = rows[i]
        got = [r.score, *[a.score for a in r.alternatives]]
        assert len(got) == len(want) and all(abs(x - y) < 1e-6 for x, (y, _) in zip(got, want, strict=True)), i
        lists = [list(r.ids), *[nbest_pieces.with_edits(list(r.ids), [(e["at"], e["length"], e["ids"]) for e in a.edits]) for a in r.alternatives]]
        gaps = [abs(x[0] - y[0]) for x, y in itertools.pairwise(want)]
        for n, ids in enumerate(lists):  # where no other segmentation scores alike, the ids are the same
            if all(g > 1e-6 for g in gaps[max(0, n - 1) : n + 1]) and (n < 2 or n + 1 < len(want)):
                assert tuple(ids) == want[n][1], (i, n)


# 5 -------------------------------------------------------------------------------------------


def test_shards(spark, sf, documents, traps):
    t = dict(documents)
    rows = queries.queries()["op5_uniform_shards"](spark, sf).collect()
    assert sorted(r.doc_id for r in rows) == sorted(t)
    assert all(r.size == len((t[r.doc_id] or "").encode()) + 1 and r.text_crc32 == brute.crc(t[r.doc_id]) and r.law == "rows" and r.grown_shard is None for r in rows)
    _exact(rows, 16)
    out = uniform_shards.stage_first(traps, shards=3, cell_rows=2)
    assert out.columns == [*traps.columns, "_shard", "slot"]
    _exact([r.asDict() | {"shard": r["_shard"]} for r in out.collect()], 3)
    assert uniform_shards.shard(traps.limit(0)).count() == 0


def _exact(rows, shards):
    by = defaultdict(list)
    for r in rows:
        by[r["shard"]].append(r["slot"])
    sizes = [len(by[s]) for s in range(shards)]
    assert max(sizes) - min(sizes) <= 1 and all(sorted(v) == list(range(len(v))) for v in by.values())


def test_matrix_is_exact_and_uniform():
    sizes, cells = np.array([5, 0, 7, 3]), np.array([4, 4, 4, 3])
    seen = np.zeros((4, 4))
    for seed in range(400):
        m = np.array([uniform_shards.row_of(sizes, cells, p, seed) for p in range(4)])
        assert (m.sum(axis=1) == sizes).all() and (m.sum(axis=0) == cells).all()
        seen += m
    assert np.allclose(seen / 400, np.outer(sizes, cells) / 15, atol=0.2)
    rng = np.random.default_rng(1)
    big = [uniform_shards.hypergeometric(rng, 3_000_000_000, 5_000_000_000, 1000) for _ in range(2000)]
    assert abs(np.mean(big) - 375) < 2 and abs(np.std(big) - 15.3) < 1.2 and uniform_shards.hypergeometric(rng, 0, 5, 3) == 0


def test_changed_partitions_are_an_error(spark, tmp_path):
    """A plan that gives other rows when it runs again must not give wrong shards; stored first, it is fine."""
    folder = str(tmp_path)

    def fewer_next_time(batches):
        import os

        from pyspark import TaskContext

        mark = f"{folder}/seen-{TaskContext.get().partitionId()}"
        again = os.path.exists(mark)
        open(mark, "w").close()
        for b in batches:
            yield b.slice(int(again))

    df = spark.range(100).repartition(4).mapInArrow(fewer_next_time, "id long")
    with pytest.raises(Exception, match="partitions changed"):
        uniform_shards.shard(df).collect()
    assert uniform_shards.stage_first(df).count() == 96


# 6 -------------------------------------------------------------------------------------------


def test_warc(spark, sf):
    pages = [(r.page_id, r.html) for r in spark.read.parquet(f"{sf}/pages.parquet").collect()]
    got = {r.page_id: (r.payload_bytes, r.payload_digest, r.record_type, r.refers_to) for r in queries.queries()["op6_warc_chunk_table"](spark, sf).collect()}
    assert got == brute.warc(pages)


def test_warc_traps(spark):
    big = "0123456789" * 30_000 + "\r\n\r\nWARC/1.1\r\n\r\n日本"
    rows = [(5, "u", big), (3, None, big), (9, "a b", None), (7, "", ""), (8, "z", "WARC/1.1\r\n\r\n"), (None, "n", big), (4, "q", "x"), (4, "q", "x")]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string")
    manifest = warc_chunks.write_archives(pages)
    chunks = warc_chunks.read_chunks(manifest, 1000)
    c = [r for r in chunks.where("page_id = 3").collect()]
    c.sort(key=lambda r: r.chunk_no)
    assert b"".join(bytes(r.data) for r in c) == big.encode() and max(len(r.data) for r in c) == 1000 and [r.chunk_no for r in c] == list(range(len(c)))
    import base64
    import hashlib

    assert all(r.sha1_so_far == base64.b32encode(hashlib.sha1(big.encode()[: r.payload_offset + len(r.data)]).digest()).decode() for r in c)
    got = {r.page_id: tuple(r)[1:] for r in warc_chunks.read_records(manifest).collect()}
    n = len(big.encode())
    assert (got[3][0], got[3][2:]) == (n, ("response", None)) and (got[5][0], got[5][2:]) == (n, ("revisit", 3)) and got[None][2:] == ("revisit", 3)
    assert got[7][2:] == ("response", None) and got[9] == (0, got[7][1], "revisit", 7) and got[4][2] == "response"
    assert warc_chunks.read_records(manifest).count() == len(rows)
    alone = {r.page_id: r.record_type for r in warc_chunks.read_records(warc_chunks.write_archives(pages, min_revisit=10)).collect()}
    assert alone[9] == "response" and alone[5] == "revisit"
    assert warc_chunks.read_records(warc_chunks.write_archives(pages.limit(0))).count() == 0


# 7, 8 ----------------------------------------------------------------------------------------


def test_line_frequency_traps(spark, traps, unique):
    out = line_frequency.judge(traps)
    assert out.count() == len(TRAPS) and out.columns == [*traps.columns, *line_frequency.MEASURES]
    want = oracle(line_frequency.ORACLE, documents=unique)
    got = line_frequency.judge(unique).select("doc_id", *line_frequency.MEASURES).toPandas()
    assert canon(got) == canon(want)
    assert line_frequency.judge(traps.limit(0)).count() == 0
    assert line_frequency.filter_documents(traps).columns == traps.columns


def test_boilerplate_lines_go_and_depleted_documents_too(spark):
    line = "this navigation line stands on every page of the host"
    docs = [(i, f"{line}\n" + " ".join(f"u{chr(97 + i % 26)}{chr(97 + i // 26)}w{chr(97 + j % 26)}{chr(97 + j // 26)}" for j in range(40)), "h") for i in range(30)]
    docs += [(100 + i, f"{line}\nonly {i}", "h") for i in range(3)] + [(200, docs[0][1], "h"), (300, f"{line}\nother host " + "v " * 3, "g")]
    df = spark.createDataFrame(docs, "doc_id long, text string, source string")
    kept = {r.doc_id: r.text for r in line_frequency.filter_documents(df).collect()}
    assert set(kept) == {*range(30), 200, 300} and all(line not in kept[i] for i in range(30)) and line in kept[300]
    many = spark.createDataFrame([(i, docs[5][1], "h") for i in range(500)], "doc_id long, text string, source string")
    assert line_frequency.filter_documents(many, copies_once=True).count() == 500  # copies are one document
    assert line_frequency.filter_documents(many).count() == 0  # else every line of them is in 500
    assert line_frequency.filter_documents(many.withColumn("doc_id", F.lit(1))).count() == 500  # rows of one id are one document
    assert line_frequency.filter_documents(many.withColumn("doc_id", F.lit(None).cast("long"))).count() == 500


def test_poisson(spark, traps):
    out = poisson_mix.mix(traps)
    assert out.columns == [*traps.columns, "_copy_no", "n_copies", "shuffle_key"]
    assert poisson_mix.mix(traps.limit(0)).count() == 0
    docs = spark.range(20_000).select(F.col("id").alias("doc_id"), F.lit("ab").alias("text"), F.when(F.col("id") < 18_000, "big").otherwise("small").alias("source"))
    n = {r.source: r.n for r in poisson_mix.mix(docs).groupBy("source").agg(F.count("*").alias("n")).collect()}
    assert abs(n["big"] - 10_000) < 500 and abs(n["small"] - 10_000) < 500
    n = {r.source: r.n for r in poisson_mix.mix(docs, {"small": 1.0}).groupBy("source").agg(F.count("*").alias("n")).collect()}
    assert set(n) == {"small"} and abs(n["small"] - 20_000) < 700
    rare = docs.where("source = 'small'").limit(20).unionByName(docs.where("source = 'big'"))
    c = poisson_mix.mix(rare).where("source = 'small' and copy_no = 1").collect()
    mean = sum(r.n_copies for r in c) / 20
    assert len(c) == 20 and abs(mean - 450.5) < 25  # a rate above RATE_STEP
    tiny = spark.createDataFrame([(1, "a", "tiny"), (2, "b" * 4_000_000, "large")], "doc_id long, text string, source string")
    few = poisson_mix.mix(tiny, shuffle=False).where("source = 'tiny'").agg(F.count("*"), F.min("copy_no"), F.max("copy_no"), F.count_distinct("copy_no"), F.max("n_copies")).first()
    assert few[0] == few[2] == few[3] == few[4] and few[1] == 1 and abs(few[0] - 2_000_000) < 10_000  # far above one array's step
    same = poisson_mix.mix(docs.repartition(7)).exceptAll(poisson_mix.mix(docs))
    assert same.count() == 0


# 9 -------------------------------------------------------------------------------------------


def test_search_in_many_shards(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text")
    want = canon(oracle(bm25_search.ORACLE))
    for kw in ({"shard_postings": 500, "block": 4}, {"shard_postings": 10**9, "block": 1}):
        assert canon(bm25_search.search(docs.repartition(3), "doc % 50 = 0", **kw).toPandas()) == want


def test_search_skips_by_known_floors(monkeypatch):
    """Floors of earlier shards leave out documents below them only, and blocks with them; reading on over most blocks changes nothing."""
    r, term = random.Random(9), lambda w: zlib.crc32(w.encode())
    texts = [[r.choice("abcd") + str(int(r.paretovariate(0.6)) % 400) for _ in range(r.randrange(5, 60))] for _ in range(300)]
    table = [sorted({term(w) for w in x}) for x in texts]
    of = lambda rows: (np.arange(len(rows)), np.array([len(table[i]) for i in rows]), np.concatenate([np.array(table[i], np.int64) for i in rows]), np.concatenate([np.array([float(sum(term(w) == t for w in texts[i])) for t in table[i]]) for i in rows]), np.array([float(len(texts[i])) for i in rows]))
    shard = bm25_search.Shard(*of(range(300)), 30.0, 1.2, 0.75, 8)
    asked = [(np.array(table[i], np.int64), np.array([1.0 + t % 7 for t in table[i]])) for i in range(0, 300, 5)]
    weight = [dict(zip(t.tolist(), w.tolist(), strict=True)) for t, w in asked]
    score = lambda w, i: sum(w[t] * f * 2.2 / (f + 1.2 * (0.25 + 0.75 * len(texts[i]) / 30)) for t, f in ((t, sum(term(x) == t for x in texts[i])) for t in table[i]) if t in w)
    want = [sorted(((-round(score(w, i), 9), i) for i in range(300) if set(w) & set(table[i])))[:10] for w in weight]
    whole = None
    for full in (0.0, 0.4, 2.0):
        monkeypatch.setattr(bm25_search, "FULL", full)
        best, seen, floor = shard.search(asked, 10)
        for (ids, scores), x in zip(best, want, strict=True):
            assert ids.tolist() == [i for _, i in x] and np.allclose(scores, [-v for v, _ in x], atol=2e-9)
        assert all(f <= -x[-1][0] for f, x in zip(floor, want, strict=True))
        known = np.array([-x[4][0] - 1e-7 for x in want])  # the fifth best is known from elsewhere
        best, fewer, after = shard.search(asked, 10, known)
        for (ids, _), x in zip(best, want, strict=True):
            assert ids.tolist()[:5] == [i for _, i in x][:5]
        assert (after >= known).all() and fewer.sum() <= seen.sum()
        whole = fewer.sum() if full == 0.0 else whole
    assert fewer.sum() < seen.sum() and fewer.sum() < whole


def test_search_gives_a_document_once_in_a_small_shard():
    """Queries whose best blocks are most of the shard are read to the end once, not in part again."""
    docs = (np.arange(40), np.full(40, 2), np.stack([np.full(40, 1), np.arange(40) % 4 + 5], axis=1).ravel(), np.ones(80), np.full(40, 9.0))
    (ids, _), = bm25_search.Shard(*docs, 9.0, 1.2, 0.75, 8).search([(np.array([1, 5, 6], np.int64), np.array([1.0, 0.5, 0.25]))], 12)[0]
    assert ids.tolist() == [*range(0, 40, 4), 1, 5]


def test_search_traps(spark, unique, traps):
    got = bm25_search.search(unique, "doc % 1 = 0", k=3).collect()
    assert {r.query_id for r in got} == {4, 5, 6, 7, 8, 9, 10, 11, 12, 13}
    by = defaultdict(list)
    for r in got:
        by[r.query_id].append(r)
    best = sorted(by[6], key=lambda r: r.rank)
    assert [r.doc_id for r in best][:2] == [5, 6] and best[0].score == best[1].score
    assert bm25_search.search(traps.limit(0), "doc % 50 = 0").count() == 0


# 10 ------------------------------------------------------------------------------------------


def test_repeated_windows(spark, sf, documents, traps, unique):
    got = {r.doc_id: (r.n_words, r.n_removed, r.kept_sha256) for r in queries.queries()["op10_superkmer_dedup"](spark, sf).collect()}
    assert got == brute.repeats(documents)
    for hot in (superkmers.HOT, 0):
        out = superkmers.remove_repeats(unique, hot=hot).withColumn("h", F.sha2("text", 256))
        assert {r.doc_id: (r.n_words, r.n_removed, r.h) for r in out.collect()} == brute.repeats(texts(unique)), hot
    assert superkmers.remove_repeats(traps).count() == len(TRAPS)
    assert superkmers.remove_repeats(traps.limit(0)).count() == 0


def test_hot_windows_are_combined(spark):
    """One passage in every document, with and without the hot path."""
    r = random.Random(4)
    docs = [(i, " ".join(f"a{r.randrange(10**6)}" for _ in range(20)) + f" {PASSAGE} " + " ".join(f"b{r.randrange(10**6)}" for _ in range(r.randrange(30)))) for i in range(150)]
    df = spark.createDataFrame(docs, "doc_id long, text string").repartition(5)
    want = brute.repeats(docs)
    for hot in (10**9, 20):
        got = superkmers.remove_repeats(df, hot=hot).withColumn("h", F.sha2("text", 256))
        assert {r.doc_id: (r.n_words, r.n_removed, r.h) for r in got.collect()} == want


def test_minimisers():
    words = [f"{i % 7}".encode() for i in range(200)]
    start, count, mins, weight = superkmers.super_kmers(words, 35, 8)
    assert count.sum() == 200 - 34 and (weight == 2).all() and len(start) == len(mins)
    x = np.random.default_rng(0).integers(0, 1000, 100).astype(np.uint64)
    for w in (1, 2, 5, 28, 100):
        assert superkmers.sliding_min(x, w).tolist() == [x[i : i + w].min() for i in range(100 - w + 1)]


def test_a_step_of_the_trie_is_one_look_up():
    """Each character leads to the next dict, the piece that ends there and its score; best_two agrees with the search over the lattice."""
    v = nbest_pieces.load_vocabulary()
    for piece, found in list(v.prefixes.items())[::7]:
        node = v.trie
        for c in piece:
            node, ends, score = node[c]
        assert ends == found and score == (found[1] if found else 0.0)
    for word in ("▁unbelievable", "▁日本é", "qqqz", "▁▁▁x\x00", "▁internationalization"):
        two = nbest_pieces.n_best(word, v, 2)
        ids, score, gap = nbest_pieces.best_two(word, v)
        assert abs(score - two[0][0]) < 1e-9 and (math.isinf(gap) if len(two) < 2 else abs(gap - two[0][0] + two[1][0]) < 1e-9) and len(ids)
