"""Line dedup by content-defined chunks (DataFrame functions only).

A rolling hash over the hashes of three consecutive lines ends a chunk wherever it is
divisible by four, so chunk borders depend on nearby lines alone and survive insertions.
Multi-line chunks found more than once in the corpus are compared byte by byte with their
first occurrence (smallest document id, then line) and removed elsewhere.

Passages shorter than the distance of two borders mostly hide in chunks with private
neighbours. remove_passages therefore lets every two neighbouring lines that the chunks leave
follow, so that no shared passage of two lines or more depends on where borders fall.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ccengine.llm.text import BLANKS, free_name, hex_number
from ccengine.scratch import stage

BASE, DIVISOR, MIN_CHARS = 257, 4, 40


def line_hashes(lines: Column) -> Column:
    """24 bits of each line's MD5."""
    return F.transform(lines, lambda x: hex_number(F.md5(x), 1, 6))


def chunk_ends(h: Column, divisor: int) -> Column:
    """Indices of the last line of each chunk, in order. h: line hashes, one or more.

    The rolling value of line i is h[i] + B h[i-1] + B^2 h[i-2]; lines before the text count as 0.
    """
    before = lambda i, k: F.coalesce(F.get(h, i - k), F.lit(0))
    ends = F.filter(F.sequence(F.lit(0), F.size(h) - 1), lambda i: (h[i] + BASE * before(i, 1) + BASE * BASE * before(i, 2)) % divisor == 0)
    return F.array_union(ends, F.array(F.size(h) - 1))


def chunks(docs: DataFrame, id_col: str, text: str, divisor: int = DIVISOR, min_chars: int = MIN_CHARS) -> DataFrame:
    """(_id, _a, _z, _s, _h): multi-line chunks from line _a to _z with their text and its hash.

    Chunks with fewer than min_chars characters besides blanks at their ends are left out.
    """
    d = docs.select(F.col(id_col).alias("_id"), F.split(F.coalesce(F.col(text), F.lit("")), "\n").alias("_l"))
    d = d.where(F.size("_l") > 1).withColumn("_x", line_hashes(F.col("_l"))).withColumn("_e", chunk_ends(F.col("_x"), divisor)).drop("_x")
    e = F.col("_e")
    spans = F.transform(e, lambda z, j: F.struct(F.coalesce(F.get(e, j - 1) + 1, F.lit(0)).alias("a"), z.alias("z")))
    c = d.select("_id", "_l", F.explode(F.filter(spans, lambda s: s["z"] > s["a"])).alias("c"))
    c = c.select("_id", F.col("c.a").alias("_a"), F.col("c.z").alias("_z"), F.array_join(F.slice("_l", F.col("c.a") + 1, F.col("c.z") - F.col("c.a") + 1), "\n").alias("_s"))
    return c.where(F.length(F.btrim("_s", F.lit(BLANKS))) >= min_chars).withColumn("_h", F.xxhash64("_s"))


def line_pairs(docs: DataFrame, id_col: str, text: str, gone: str) -> DataFrame:
    """(_id, _a, _z, _s, _h): every two neighbouring non-blank lines _a and _z with the text from one to the other and its hash.

    Pairs inside one of a row's spans in the column gone (null: none) are left out.
    """
    d = docs.select(F.col(id_col).alias("_id"), F.split(F.coalesce(F.col(text), F.lit("")), "\n").alias("_l"), F.col(gone).alias("_gone"))
    d = d.withColumn("_e", F.filter(F.sequence(F.lit(0), F.size("_l") - 1), lambda i: F.btrim(F.col("_l")[i], F.lit(BLANKS)) != "")).where(F.size("_e") > 1)
    e = F.col("_e")
    pairs = F.transform(F.slice(e, 1, F.size(e) - 1), lambda a, j: F.struct(a.alias("a"), F.get(e, j + 1).alias("z")))
    left = F.filter(pairs, lambda x: ~F.exists("_gone", lambda g: (g["_a"] <= x["a"]) & (x["z"] <= g["_z"])))
    c = d.select("_id", "_l", F.explode(F.when(F.col("_gone").isNull(), pairs).otherwise(left)).alias("c"))
    c = c.select("_id", F.col("c.a").alias("_a"), F.col("c.z").alias("_z"), F.array_join(F.slice("_l", F.col("c.a") + 1, F.col("c.z") - F.col("c.a") + 1), "\n").alias("_s"))
    return c.withColumn("_h", F.xxhash64("_s"))


def _repeated(occ: DataFrame) -> DataFrame:
    """(_id, _a, _z) of the spans in occ(_id, _a, _z, _s, _h) that repeat an earlier one byte by byte."""
    first = occ.groupBy("_h").agg(F.count("*").alias("n"), F.min(F.struct("_id", "_a")).alias("first")).where("n > 1").drop("n")
    first = stage(first, "first")  # stored, so that the join below has an exchange on both sides and skewed hashes can be split
    hits = stage(occ.join(first.hint("merge"), "_h").select("*", F.col("first").eqNullSafe(F.struct("_id", "_a")).alias("_is_first")).drop("first"), "hits")
    originals = stage(hits.where("_is_first").groupBy("_h").agg(F.min("_s").alias("_o")), "originals")
    return hits.where("not _is_first").join(originals.hint("merge"), "_h").where("_s = _o").select("_id", "_a", "_z")


def repeated_chunks(docs: DataFrame, id_col: str = "doc_id", text: str = "text", divisor: int = DIVISOR, min_chars: int = MIN_CHARS) -> DataFrame:
    """(_id, _a, _z): line spans that repeat an earlier one byte by byte."""
    return _repeated(chunks(docs, id_col, text, divisor, min_chars))


def _runs(spans: Column, lines: Column, min_chars: int) -> Column:
    """Sorted spans (_a, _z) that share a line put together; runs with fewer than min_chars characters are left out."""
    before = lambda x, j: F.coalesce(F.get(spans, j - 1)["_z"] >= x["_a"], F.lit(False))
    after = lambda x, j: F.coalesce(F.get(spans, j + 1)["_a"] <= x["_z"], F.lit(False))
    runs = F.zip_with(F.filter(spans, lambda x, j: ~before(x, j)), F.filter(spans, lambda x, j: ~after(x, j)), lambda a, z: F.struct(a["_a"].alias("_a"), z["_z"].alias("_z")))
    return F.filter(runs, lambda r: F.length(F.btrim(F.array_join(F.slice(lines, r["_a"] + 1, r["_z"] - r["_a"] + 1), "\n"), F.lit(BLANKS))) >= min_chars)


def _without(docs: DataFrame, spans: DataFrame, id_col: str, text: str, min_run: int = 0) -> DataFrame:
    """docs without the lines of spans(_id, _a, _z) in runs of min_run characters or more, plus n_lines and n_removed_lines."""
    lists = spans.groupBy("_id").agg(F.sort_array(F.collect_set(F.struct("_a", "_z"))).alias("_cut"))
    total, gone = free_name(docs.columns, "n_lines"), free_name(docs.columns, "n_removed_lines")
    packed = docs.select(F.struct("*").alias("_row"), F.col(id_col).alias("_key"))
    j = packed.join(lists, packed["_key"].eqNullSafe(lists["_id"]), "left")
    lines = F.split(F.coalesce(F.col("_row")[text], F.lit("")), "\n")
    j = j.withColumn("_lines", lines)
    if min_run:
        j = j.withColumn("_cut", _runs(F.col("_cut"), F.col("_lines"), min_run))
    cut = F.flatten(F.transform("_cut", lambda c: F.sequence(c["_a"], c["_z"])))
    j = j.withColumn("_keep", F.when(F.size("_cut") > 0, F.array_except(F.sequence(F.lit(0), F.size("_lines") - 1), cut)))
    every = F.col("_lines")
    kept = F.array_join(F.transform("_keep", lambda i: every[i]), "\n")
    new = F.when(F.col("_keep").isNull(), F.col("_row")[text]).otherwise(kept)
    size = F.size("_lines").cast("long")
    return j.select(*[new.alias(c) if c == text else F.col("_row")[c].alias(c) for c in docs.columns], size.alias(total), (size - F.coalesce(F.size("_keep").cast("long"), size)).alias(gone))


def remove_repeats(docs: DataFrame, id_col: str = "doc_id", text: str = "text", divisor: int = DIVISOR, min_chars: int = MIN_CHARS) -> DataFrame:
    """docs with repeated chunks cut from the text, plus n_lines and n_removed_lines.

    All columns stay; the two added names get leading underscores if they are taken. Null
    texts stay null, with one (empty) line. Rows that share a document id count as one
    document: a repeat between them at the same line is kept. Null ids are one id, the
    smallest. An empty table gives an empty one.
    """
    return _without(docs, repeated_chunks(docs, id_col, text, divisor, min_chars), id_col, text)


def remove_passages(docs: DataFrame, id_col: str = "doc_id", text: str = "text", min_chars: int = MIN_CHARS) -> DataFrame:
    """remove_repeats, and passages of any length from two lines on that its chunks leave.

    Repeated chunks go first. Then a line goes if it lies in a run of min_chars characters or more in
    which every two neighbouring non-blank lines stand together earlier, by id and line, or in a
    repeated chunk. So all repeats of a passage go wherever they begin and end. Pairs inside repeated
    chunks need no search: each stands earlier too, in the chunk's first occurrence, so no first
    occurrence of a pair is among them. The first occurrence of a line in the corpus always stays.
    """
    spans = stage(repeated_chunks(docs, id_col, text, min_chars=min_chars), "chunks")
    gone = spans.groupBy("_id").agg(F.collect_set(F.struct("_a", "_z")).alias("_gone"))
    d = docs.select(F.col(id_col).alias("_key"), F.col(text).alias("_text"))
    rest = stage(d.join(gone, F.col("_key").eqNullSafe(F.col("_id")), "left").select("_key", "_text", "_gone"), "rest")
    pairs = _repeated(line_pairs(rest, "_key", "_text", "_gone"))
    return _without(docs, spans.union(pairs), id_col, text, min_chars)


def query(spark, d: str) -> DataFrame:
    """Line counts and digest of what is left of every document."""
    docs = spark.read.parquet(f"{d}/documents.parquet").select("doc_id", "text")
    return remove_repeats(docs).select("doc_id", "n_lines", "n_removed_lines", F.md5(F.coalesce("text", F.lit(""))).alias("kept_md5"))


ORACLE = r"""
WITH d AS (SELECT doc_id, string_split(coalesce(text, ''), chr(10)) l FROM documents),
u AS (SELECT doc_id, unnest(range(0, len(l))) i, unnest(l) s FROM d),
h AS (SELECT doc_id, i, s, ('0x' || substr(md5(s), 1, 6))::BIGINT h FROM u),
r AS (SELECT doc_id, i, s, (h + 257 * coalesce(lag(h, 1) OVER w, 0) + 66049 * coalesce(lag(h, 2) OVER w, 0)) % 4 = 0 ends FROM h WINDOW w AS (PARTITION BY doc_id ORDER BY i)),
c AS (SELECT doc_id, i, s, sum(ends::INT) OVER (PARTITION BY doc_id ORDER BY i) - ends::INT c FROM r),
k AS MATERIALIZED (SELECT doc_id, c, min(i) a, count(*) n, string_agg(s, chr(10) ORDER BY i) t FROM c GROUP BY doc_id, c),
m AS (SELECT *, row_number() OVER (PARTITION BY t ORDER BY doc_id, a) o FROM k WHERE n > 1 AND length(trim(t, E' \t\n\x0b\x0c\r')) >= 40),
j AS (SELECT k.doc_id, k.a, k.n, k.t, coalesce(m.o > 1, FALSE) gone FROM k LEFT JOIN m ON m.doc_id = k.doc_id AND m.a = k.a)
SELECT doc_id, sum(n)::BIGINT AS n_lines, coalesce(sum(n) FILTER (gone), 0)::BIGINT AS n_removed_lines, md5(coalesce(string_agg(t, chr(10) ORDER BY a) FILTER (NOT gone), '')) AS kept_md5 FROM j GROUP BY doc_id"""
