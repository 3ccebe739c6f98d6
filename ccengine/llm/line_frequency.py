"""Quality rules with cross-document line frequency (DataFrame functions only).

Lines are normalised and hashed; for each host the distinct documents that hold a line are
counted; lines above the host's limit are boilerplate. They are removed, and a document is
rejected if too little is left. With ``copies_once`` exact copies of a text count as one
document, so that lines of a text that was crawled often are left to deduplication.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ccengine.llm.text import BLANKS, free_name, words
from ccengine.scratch import stage

MIN_DOCS, HOST_SHARE = 10, 0.05  # a line is boilerplate above max(MIN_DOCS, HOST_SHARE * documents of the host)
MIN_WORDS, MIN_KEPT_SHARE = 10, 0.3  # a document with less than this left is depleted


def normal_line(line: Column) -> Column:
    """Lower-cased, trimmed, blanks as one space, digits as 0."""
    plain = F.translate(F.lower(F.btrim(line, F.lit(BLANKS))), "\t\x0b\x0c\r123456789", "    000000000")
    return F.when(plain.contains("  "), F.regexp_replace(plain, " {2,}", " ")).otherwise(plain)


def line_key(line: Column) -> Column:
    return F.xxhash64(normal_line(line))


def _blank(line: Column) -> Column:
    return F.btrim(line, F.lit(BLANKS)) == ""


def text_measures(docs: DataFrame, text: str = "text") -> DataFrame:
    """docs plus _n_words, _word_chars, _n_symbols, _n_dup_lines and _n_repeat_words of each whole text,
    and _lines: (k, c), key and word count, of each line that is not blank.

    Repeated words are those inside a window of five words that occurs twice or more in the
    text. Windows are 64-bit hashes; only texts with an equal pair are sorted to place them.
    """
    body = F.coalesce(F.col(text), F.lit(""))
    lines = F.filter(F.split(body, "\n"), lambda x: ~_blank(x))
    d = docs.withColumns({"_w": words(F.col(text)), "_l": lines, "_n_symbols": F.regexp_count(body, F.lit(r"[#*$%&|<>]")).cast("long")})
    d = d.withColumns({"_n_words": F.size("_w").cast("long"), "_word_chars": F.length(F.array_join("_w", "")).cast("long"), "_n_dup_lines": (F.size("_l") - F.size(F.array_distinct("_l"))).cast("long"), "_x": F.transform("_w", lambda x: F.xxhash64(x)), "_normal": F.transform("_l", normal_line)}).drop("_w", "_l")
    n_words = lambda x: F.length(x) - F.length(F.replace(x, F.lit(" "), F.lit(""))) + 1
    d = d.withColumn("_lines", F.transform("_normal", lambda x: F.struct(F.xxhash64(x).alias("k"), n_words(x).alias("c")))).drop("_normal")
    x = F.col("_x")
    window = F.transform(F.sequence(F.lit(0), F.size(x) - 5), lambda i: F.xxhash64(x[i], x[i + 1], x[i + 2], x[i + 3], x[i + 4]))
    d = d.withColumn("_h", F.when(F.size(x) >= 5, window)).drop("_x")
    d = d.withColumn("_twice", F.coalesce(F.size(F.array_distinct("_h")) < F.size("_h"), F.lit(False)))
    placed = F.sort_array(F.transform("_h", lambda h, i: F.struct(h.alias("h"), i.alias("i"))))
    d = d.withColumn("_s", F.when(F.col("_twice"), placed)).drop("_h", "_twice")
    s = F.col("_s")
    equal = lambda e, j: F.coalesce(e["h"] == F.get(s, j - 1)["h"], F.lit(False)) | F.coalesce(e["h"] == F.get(s, j + 1)["h"], F.lit(False))
    d = d.withColumn("_p", F.sort_array(F.transform(F.filter(s, equal), lambda e: e["i"]))).drop("_s")
    p = F.col("_p")
    cover = F.aggregate(F.transform(p, lambda v, j: F.least(F.lit(5), F.coalesce(v - F.get(p, j - 1), F.lit(5)))), F.lit(0), lambda a, v: a + v)
    return d.withColumn("_n_repeat_words", F.coalesce(cover, F.lit(0)).cast("long")).drop("_p")


def frequent_lines(rows: DataFrame, min_docs: int, host_share: float, copies_once: bool) -> DataFrame:
    """(_host, _k) of lines found in more distinct documents of their host than the limit.

    rows(_host, _t, _doc, _lines). Rows with one id are one document; a row without an id is
    known by its text. The distinct runs on host, line and document together, so that a line of a
    third of all documents is counted by all tasks.
    """
    unit = [F.col("_t")] if copies_once else [F.col("_doc"), F.when(F.col("_doc").isNull(), F.col("_t")).alias("_no_doc")]
    line = F.explode(F.array_distinct(F.transform("_lines", lambda x: x["k"]))).alias("_k")
    df = rows.select("_host", *unit, line).distinct().groupBy("_host", "_k").agg(F.count("*").alias("df")).where(F.col("df") > min_docs)
    size = rows.select("_host", *unit).distinct().groupBy("_host").agg(F.count("*").alias("docs"))
    return df.join(size, "_host").where(F.col("df") > F.col("docs") * host_share).select("_host", "_k")


MEASURES = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "n_line_words", "kept"]


def _keys(docs: DataFrame, text: str, host: str) -> dict[str, Column]:
    return {"_host": F.coalesce(F.col(host).cast("string"), F.lit("")), "_t": F.md5(F.coalesce(F.col(text), F.lit("")))}


def verdicts(docs: DataFrame, text: str, host: str, id_col: str, min_docs: int, host_share: float, min_words: int, min_kept_share: float, copies_once: bool) -> DataFrame:
    """One row a host and text (_host, _t): the measures and _cut, the keys of its boilerplate lines (null: none).

    Texts are split once: their measures and line keys are stored before anything is joined to
    them, which also keeps later filters out of their expressions.
    """
    own = ["_n_words", "_word_chars", "_n_symbols", "_n_dup_lines", "_n_repeat_words"]
    slim = docs.select(F.col(text).alias("_text"), F.col(id_col).alias("_doc"), *[c.alias(k) for k, c in _keys(docs, text, host).items()])
    rows = stage(text_measures(slim, "_text").select("_host", "_t", "_doc", *own, "_lines", F.monotonically_increasing_id().alias("_rid")), "measures")
    frequent = frequent_lines(rows, min_docs, host_share, copies_once)
    hits = rows.select("_rid", "_host", F.explode("_lines").alias("e")).select("_rid", "_host", F.col("e.k").alias("_k"), F.col("e.c").alias("_c")).join(frequent, ["_host", "_k"])
    per = hits.groupBy("_rid").agg(F.sum("_c").alias("_gone"), F.collect_set("_k").alias("_cut"))
    v = rows.drop("_lines", "_doc").join(per, "_rid", "left").withColumns({c[1:]: F.col(c) for c in own})
    v = v.withColumn("n_line_words", F.coalesce("_gone", F.lit(0)).cast("long"))
    n, left = F.col("n_words"), F.col("n_words") - F.col("n_line_words")
    v = v.withColumn("base_failed", (n < min_words) | (100 * F.col("n_repeat_words") > 20 * n))
    depleted = (F.col("n_line_words") > 0) & ((left < min_words) | (left < min_kept_share * n))
    v = v.withColumn("kept", ~F.col("base_failed") & ~depleted).select("_host", "_t", *MEASURES, "_cut")
    return stage(v.dropDuplicates(["_host", "_t"]), "verdicts")


LIMITS = {"min_docs": MIN_DOCS, "host_share": HOST_SHARE, "min_words": MIN_WORDS, "min_kept_share": MIN_KEPT_SHARE, "copies_once": False}


def judge(docs: DataFrame, text: str = "text", host: str = "source", id_col: str = "doc_id", **limits) -> DataFrame:
    """docs with the measures, base_failed, n_line_words (words in boilerplate lines) and kept.

    All input columns stay; added columns (MEASURES) get underscores if their names are
    taken. Null texts count as empty and fail the base rule; a null host is the host "";
    rows with one id count once in line frequencies, rows without an id once a text; copies of a
    text in one host get one verdict; an empty table gives an empty one. limits are those of
    LIMITS; copies_once counts copies of a text as one document.
    """
    v = verdicts(docs, text, host, id_col, **{**LIMITS, **limits}).drop("_cut")
    row = docs.select(F.struct("*").alias("_row"), *[c.alias(k) for k, c in _keys(docs, text, host).items()])
    named = [F.col(m).alias(free_name(docs.columns, m)) for m in MEASURES]
    return row.join(v, ["_host", "_t"]).select("_row.*", *named)


def filter_documents(docs: DataFrame, text: str = "text", host: str = "source", id_col: str = "doc_id", **limits) -> DataFrame:
    """The documents that are kept, without their boilerplate lines, with docs' own columns."""
    v = verdicts(docs, text, host, id_col, **{**LIMITS, **limits}).where("kept").select("_host", "_t", "_cut")
    row = docs.select(F.struct("*").alias("_row"), *[c.alias(k) for k, c in _keys(docs, text, host).items()])
    cut, body = F.col("_cut"), F.col("_row")[text]
    bare = F.array_join(F.filter(F.split(body, "\n"), lambda x: _blank(x) | ~F.array_contains(cut, line_key(x))), "\n")
    return row.join(v, ["_host", "_t"]).select(*[F.when(cut.isNotNull(), bare).otherwise(body).alias(c) if c == text else F.col("_row")[c].alias(c) for c in docs.columns])


def query(spark, d: str) -> DataFrame:
    """Verdict of every document."""
    docs = spark.read.parquet(f"{d}/documents.parquet").select("doc_id", "text", "source")
    return judge(docs).select("doc_id", *MEASURES)


ORACLE = r"""
WITH d AS (SELECT doc_id, coalesce(text, '') t, coalesce(source, '') h FROM documents),
w AS MATERIALIZED (SELECT doc_id, t, h, list_filter(regexp_split_to_array(t, '[ \x09-\x0D]+'), lambda x: x <> '') w FROM d),
g AS (SELECT doc_id, unnest(range(1, len(w) - 3)) i, unnest(list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i+4], ' '))) s FROM w WHERE len(w) >= 5),
p AS (SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, s) n FROM g) WHERE n > 1),
r AS (SELECT doc_id, sum(least(5, coalesce(i - j, 5)))::BIGINT n FROM (SELECT doc_id, i, lag(i) OVER (PARTITION BY doc_id ORDER BY i) j FROM p) GROUP BY doc_id),
l0 AS MATERIALIZED (SELECT doc_id, h, t, unnest(string_split(t, chr(10))) l FROM d),
l AS MATERIALIZED (SELECT doc_id, h, t, l, regexp_replace(regexp_replace(lower(trim(l, E' \t\n\x0b\x0c\r')), '[ \x09-\x0D]+', ' ', 'g'), '[0-9]', '0', 'g') k FROM l0 WHERE trim(l, E' \t\n\x0b\x0c\r') <> ''),
dl AS (SELECT doc_id, count(*) - count(DISTINCT l) n FROM l GROUP BY doc_id),
hs AS (SELECT h, count(DISTINCT doc_id) docs FROM d GROUP BY h),
f AS (SELECT h, k FROM (SELECT h, k, count(DISTINCT doc_id) df FROM l GROUP BY h, k) JOIN hs USING (h) WHERE df > 10 AND df > docs * 0.05),
x AS (SELECT doc_id, sum(len(list_filter(regexp_split_to_array(l, '[ \x09-\x0D]+'), lambda x: x <> '')))::BIGINT n FROM l JOIN f USING (h, k) GROUP BY doc_id),
m AS (SELECT w.doc_id, len(w)::BIGINT n_words, length(array_to_string(w, ''))::BIGINT word_chars, (length(t) - length(regexp_replace(t, '[#*$%&|<>]', '', 'g')))::BIGINT n_symbols, coalesce(dl.n, 0)::BIGINT n_dup_lines, coalesce(r.n, 0) n_repeat_words, coalesce(x.n, 0) n_line_words FROM w LEFT JOIN dl USING (doc_id) LEFT JOIN r USING (doc_id) LEFT JOIN x USING (doc_id)),
b AS (SELECT *, n_words < 10 OR 100 * n_repeat_words > 20 * n_words AS base_failed FROM m)
SELECT *, NOT base_failed AND NOT (n_line_words > 0 AND (n_words - n_line_words < 10 OR n_words - n_line_words < 0.3 * n_words)) AS kept FROM b"""
