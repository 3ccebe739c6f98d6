"""The pipeline stage by stage on a small table."""

from __future__ import annotations

import random
from collections import Counter

import corpus_pipeline
from ccengine.llm import nbest_pieces
from tests.llm import brute


def test_stages(spark, sf, tmp_path):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns = docs.columns
    seen = {}
    for k, (name, step) in enumerate(corpus_pipeline.STAGES):
        before = {r.doc_id: r.text for r in docs.collect()}
        out = step(spark, docs, sf)
        if k < len(corpus_pipeline.STAGES) - 1:
            assert out.columns == columns, name
        out.write.parquet(str(tmp_path / str(k)))
        docs = spark.read.parquet(str(tmp_path / str(k)))
        ids = [r.doc_id for r in docs.collect()]
        assert set(ids) <= set(before)
        seen[name] = (len(before), len(ids))
        if k == 0:
            bad = {i for i, t in before.items() if len(brute.WORD.findall(t or "")) < 10}
            assert not bad & set(ids) and len(ids) > 0.8 * len(before)
        if k == 1:
            assert len(ids) == len(before) and all(len(r.text) <= len(before[r.doc_id]) and r.n_chars == len(r.text) for r in docs.collect())
        if k == 2:
            texts = [before[i] for i in ids]
            assert len(ids) == len(set(ids)) and len(texts) == len(set(texts))
            assert {before[i] for i in before} >= set(texts)
            first = {}
            for i in sorted(before):
                first.setdefault(before[i], i)
            assert set(ids) <= set(first.values())  # of exact copies, the smallest id stays
        if k == 4:
            assert sorted(ids) == sorted(before for before in ids) and all(r.round_trip for r in docs.collect())
    whole = corpus_pipeline.run(spark, sf)
    assert sorted(map(tuple, whole.select("doc_id", "n_pieces", "ids_hash").collect())) == sorted(map(tuple, docs.select("doc_id", "n_pieces", "ids_hash").collect()))


def test_run_against_plain_python(spark, sf, tmp_path):
    """run() on a small table with planted lines, passages and copies, against stages in plain Python that share no code with it."""
    r = random.Random(5)
    said = lambda n: " ".join(f"w{r.randrange(5000)}" for _ in range(n))
    rows = [(x.doc_id, x.text, x.lang, x.source) for x in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    top = max(i for i, *_ in rows) + 1
    base, passage, menu = said(200).split(), "\n".join(said(12) for _ in range(4)), "home and news and all that every page of this host says"
    rows += [(top + n, said(60) + (f"\n{menu}" if n < 14 else ""), "en", "src0") for n in range(20)]
    rows += [(top + 30 + n, f"{said(40)}\n{passage}\n{said(40)}", "en", "src1") for n in range(5)]
    rows += [(top + 40 + n, " ".join([*base[:50], f"m{n}", *base[51:]]), "en", "src2") for n in range(12)]  # near copies
    rows += [(top + 60 + n, " ".join(base[: 200 - 12 * n]), "en", "src3") for n in range(6)]  # nearer and farther
    rows += [(top + 70, "", "en", "src4"), (top + 71, None, "en", "src4"), (top + 72, said(80), None, None), (top + 73, "a b c " * 30, "en", "src4")]
    table = spark.createDataFrame([(*x, len(x[1] or "")) for x in rows], "doc_id long, text string, lang string, source string, n_chars long")
    table.write.parquet(str(tmp_path / "documents.parquet"))
    kept = brute.quality([(i, t, s) for i, t, _, s in rows])
    assert len(kept) < len(rows) and all(menu not in t for _, t, _ in kept)
    cut = brute.passages([(i, t) for i, t, _ in kept])
    kept = [(i, "\n".join(x for n, x in enumerate(t.split("\n")) if n not in set(cut[i])) if cut[i] else t, s) for i, t, s in kept]
    assert sum(map(bool, cut.values())) >= 4
    alone = brute.near_groups(kept)
    assert len(alone) <= len(kept) - 14
    v = nbest_pieces.load_vocabulary()
    pieces = {p: x for p, x in v.prefixes.items() if x}
    short = {i: t for i, t, _ in alone if len(t) <= 3000}
    best = {i: brute.k_best(t, pieces, v.byte_ids, v.byte_score, 3) for i, t in short.items()}
    want = Counter(i for i, _, _ in brute.poisson(alone))
    got = corpus_pipeline.run(spark, str(tmp_path)).collect()
    assert Counter(x.doc_id for x in got) == want
    assert all(x.round_trip for x in got) and len(short) > 100
    for x in got:
        if x.doc_id in short:
            scores = [s for s, _ in best[x.doc_id]]
            assert all(abs(a - b) < 1e-6 for a, b in zip([x.best_score, *x.other_scores], scores, strict=True)), x.doc_id


def test_boilerplate_goes_from_large_hosts(spark):
    """A line in 12 of a host's 200 texts, and one in 10 of them."""
    line, rare = "subscribe to our letter and never miss a page", "a line that ten pages of the host share"
    own = lambda i: " ".join(f"w{chr(97 + i // 26)}{chr(97 + i % 26)}x{chr(97 + j)}" for j in range(20))
    texts = [own(i) + (f"\n{line}" if i < 12 else f"\n{rare}" if i < 22 else "") for i in range(200)] + [f"only {c} word\n{line}" for c in "abc"]
    docs = spark.createDataFrame([(i, t, "en", "h", len(t)) for i, t in enumerate(texts)], "doc_id long, text string, lang string, source string, n_chars long")
    got = {r.doc_id: (r.text, r.n_chars) for r in corpus_pipeline.quality_rules(spark, docs, "").collect()}
    assert got == {i: (t, len(t)) for i, t in ((i, texts[i].removesuffix(f"\n{line}")) for i in range(200))}
