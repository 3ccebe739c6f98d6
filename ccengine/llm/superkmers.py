"""Exact substring dedup of 35-word windows by super-k-mers.

Each window is known by its minimiser, the least hash of the 8-word grams in it; consecutive
windows with one minimiser form a super-k-mer. First only minimisers are counted: windows
whose minimiser occurs once in the corpus cannot repeat. The super-k-mers of the others
travel as one packed string to the minimiser's bucket, where their windows are sorted and
equal neighbours are repeats, compared word by word.

Copies of a text are recognised by its digest beforehand: all their windows repeat, and one
of them stands for all in the buckets. A super-k-mer of many windows, as repetitive texts
have, is cut into pieces of PIECE windows that overlap by width - 1 words. A minimiser of more
than HOT windows is split by the window itself: each task sends a window once, and reports
windows that it saw twice as repeats on the spot, so no bucket grows with the data.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ccengine.llm.memory import give_back
from ccengine.llm.text import added_names, numbered, place
from ccengine.scratch import stage

WIDTH, GRAM, HOT, HELD, PIECE, SENT = 35, 8, 7_000, 100_000, 256, 20_000
_P, _Q = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xD6E8FEB86659FD93)


def gram_hashes(words: list[bytes], m: int) -> np.ndarray:
    """Hash of every run of m words."""
    from xxhash import xxh64_intdigest

    h = np.fromiter(map(xxh64_intdigest, words), np.uint64, len(words))
    n = len(h) - m + 1
    acc = h[:n].copy()
    for j in range(1, m):
        acc *= _P
        acc += h[j : j + n]
    acc ^= acc >> np.uint64(32)
    acc *= _Q
    acc ^= acc >> np.uint64(29)
    return acc


def sliding_min(x: np.ndarray, w: int) -> np.ndarray:
    """Minimum of every run of w values, by doubling."""
    size, cur = 1, x
    while size * 2 <= w:
        cur = np.minimum(cur[:-size], cur[size:])
        size *= 2
    n = len(x) - w + 1
    return np.minimum(cur[:n], cur[w - size : w - size + n])


def super_kmers(words: list[bytes], width: int, m: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """First window, number of windows (PIECE at most), minimiser and weight of each super-k-mer, in order.

    The weight is 2 if the minimiser occurs more than once in the text (a window may then
    repeat inside one super-k-mer), else 1.
    """
    g = gram_hashes(words, m)
    low = sliding_min(g, width - m + 1)
    start = np.concatenate([[0], np.flatnonzero(low[1:] != low[:-1]) + 1])
    size = np.diff(np.concatenate([start, [len(low)]]))
    if size.max() > PIECE:
        cuts = -(-size // PIECE)
        first = np.repeat(np.cumsum(cuts) - cuts, cuts)
        start = np.repeat(start, cuts) + PIECE * (np.arange(int(cuts.sum())) - first)
    count = np.diff(np.concatenate([start, [len(low)]]))
    mins = low[start]
    s = np.sort(g)
    twice = s[1:][s[1:] == s[:-1]]
    weight = 1 + np.isin(mins, twice) if len(twice) else np.ones(len(mins), np.int64)
    return start, count, mins, weight


def _lists(parts: list[np.ndarray], kind: pa.DataType) -> pa.Array:
    offsets = np.concatenate([[0], np.cumsum([len(p) for p in parts])]).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.concatenate(parts) if parts else [], kind))


def _scan(width: int, m: int):
    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            keys, found = [], []
            for t, x in zip(b.column(0), b.column(1), strict=True):
                w = (x.as_py() or b"").split()
                if len(w) >= width:
                    keys.append(t.as_py())
                    found.append(super_kmers(w, width, m))
            yield pa.RecordBatch.from_arrays([pa.array(keys, pa.binary()), *(_lists([f[i].view(np.int64) if i == 2 else f[i] for f in found], kind) for i, kind in enumerate((pa.int32(), pa.int32(), pa.int64(), pa.int32())))], names=["t", "start", "count", "mins", "weight"])

    return scan


def _cut(width: int):
    """Packed super-k-mers of the candidates of each text; windows of hot minimisers are combined first."""

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from xxhash import xxh64_intdigest

        held: dict[bytes, tuple[bytes, int] | None] = {}  # windows of hot minimisers: the first place, None once it is told to repeat
        out: list[tuple] = []
        size = 0

        def emit(least: int = 1) -> Iterator[pa.RecordBatch]:
            nonlocal size
            if len(out) >= least or size > 8 << 20:
                for lo in range(0, len(out), SENT):
                    cols = zip(*out[lo : lo + SENT], strict=True)
                    yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, (pa.int64(), pa.binary(), pa.int32(), pa.int32(), pa.binary()), strict=True)], names=["bucket", "t", "start", "n", "s"])
                out.clear()
                size = 0

        bucket = lambda s: xxh64_intdigest(s, 1) - (1 << 63)

        def release() -> Iterator[pa.RecordBatch]:
            """A row for each window held: with its place, or without if its repeats are told."""
            nonlocal size
            for s, where in held.items():
                t, start = where or (None, 0)
                out.append((bucket(s), t, start, 1, s))
                size += len(s)
                yield from emit(SENT)
            held.clear()

        def hot(t: bytes, w: list[bytes], start: int, n: int) -> Iterator[pa.RecordBatch]:
            """Holds the windows of a hot piece; those held already repeat, neighbours among them in one row."""
            a = None
            for i in range(start, start + n):
                s = b" ".join(w[i : i + width])
                seen = s in held
                if seen:
                    if first := held[s]:
                        out.append((bucket(first[0]), *first, 1, None))
                        held[s] = None
                    a = i if a is None else a
                else:
                    held[s] = (t, i)
                if a is not None and not seen:
                    out.append((bucket(t), t, a, i - a, None))
                    a = None
            if a is not None:
                out.append((bucket(t), t, a, start + n - a, None))
            if len(held) > HELD:
                yield from release()
            yield from emit(SENT)

        done: set[bytes] = set()  # copies of one text meet in one task, next to each other
        for b in batches:
            for t, x, cand in zip(b.column(0).to_pylist(), b.column(1), b.column(2), strict=True):
                if t in done:
                    continue
                done = {t}
                w = (x.as_py() or b"").split()
                for c in cand.as_py():
                    start, n = c["start"], c["count"]
                    if c["hot"]:
                        yield from hot(t, w, start, n)
                        continue
                    s = b" ".join(w[start : start + n + width - 1])
                    size += len(s)
                    out.append((c["mins"], t, start, n, s))
                    yield from emit(SENT)
        yield from release()
        yield from emit()
        give_back()

    return cut


def _judge(width: int):
    """Rows sorted by bucket: word spans (t, a, z) that repeated windows cover."""

    def windows(s: bytes, n: int) -> list[bytes]:
        if n == 1:
            return [s]
        w = s.split(b" ")
        ends = np.cumsum([len(x) + 1 for x in w]).tolist()
        starts = [0, *ends]
        return [s[starts[i] : ends[i + width - 1] - 1] for i in range(n)]

    def bucket(rows: list[tuple]) -> Iterator[tuple[bytes, int, int]]:
        one = sorted((x, k, i) for k, (_, _, n, s) in enumerate(rows) for i, x in enumerate(windows(s, n)))
        hits: dict[int, list[int]] = {}
        for j, (x, k, i) in enumerate(one):
            told = rows[k][0] is None
            if j and one[j - 1][0] == x or j + 1 < len(one) and one[j + 1][0] == x or told:
                if not told:
                    hits.setdefault(k, []).append(i)
        for k, at in hits.items():
            t, start = rows[k][0], rows[k][1]
            at.sort()
            a = z = None
            for i in at:
                if a is None or i > z:
                    if a is not None:
                        yield t, start + a, start + z
                    a = i
                z = i + width
            yield t, start + a, start + z

    def judge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, rows, out = None, [], []

        def emit() -> pa.RecordBatch:
            cols = zip(*out, strict=True) if out else [[]] * 3
            b = pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, (pa.binary(), pa.int32(), pa.int32()), strict=True)], names=["t", "a", "z"])
            out.clear()
            return b

        for b in batches:
            for key, t, start, n, s in zip(*(c.to_pylist() for c in b.columns), strict=True):
                if s is None:
                    out.append((t, start, start + n - 1 + width))
                    continue
                if key != last:
                    if len(rows) > 1 or rows and rows[0][2] > 1:
                        out.extend(bucket(rows))
                    last, rows = key, []
                rows.append((t, start, n, s))
            if len(out) > 20_000:
                yield emit()
        if len(rows) > 1 or rows and rows[0][2] > 1:
            out.extend(bucket(rows))
        yield emit()
        give_back()

    return judge


def digest(text: Column) -> Column:
    """128 bits that stand for a text."""
    return F.unhex(F.md5(F.coalesce(text, F.lit("")).cast("binary")))


def repeated_spans(docs: DataFrame, text: str = "text", width: int = WIDTH, gram: int = GRAM, hot: int = HOT) -> DataFrame:
    """(t, whole, cuts) of texts with something to remove: t digest, whole whether the text
    itself occurs more than once, cuts the word spans [a, z) that repeated windows cover."""
    keyed = docs.select(digest(F.col(text)).alias("t"), F.col(text).cast("binary").alias("x"))
    scanned = keyed.mapInArrow(_scan(width, gram), "t binary, start array<int>, count array<int>, mins array<long>, weight array<int>")
    found = scanned.select("t", F.explode(F.arrays_zip("start", "count", "mins", "weight")).alias("k")).groupBy("t", F.col("k.start").alias("start")).agg(F.min("k.count").alias("count"), F.min("k.mins").alias("mins"), F.min("k.weight").alias("weight"), F.count("*").alias("copies"))
    found = stage(found, "kmers")
    often = stage(found.groupBy("mins").agg(F.sum("weight").alias("w"), F.sum("count").alias("n")).where("w > 1").select("mins", (F.col("n") > hot).alias("hot")), "minimisers")
    cand = found.join(often, "mins").groupBy("t").agg(F.collect_list(F.struct("start", "count", "mins", "hot")).alias("cand"))
    cand = stage(cand, "candidates")
    joined = keyed.join(cand, "t")
    packed = joined.mapInArrow(_cut(width), "bucket long, t binary, start int, n int, s binary")
    spans = packed.repartition("bucket").sortWithinPartitions("bucket").mapInArrow(_judge(width), "t binary, a int, z int")
    copies = found.groupBy("t").agg(F.max("copies").alias("c")).where("c > 1").select("t", F.lit(True).alias("whole"), F.lit(None).cast("struct<a:int,z:int>").alias("cut"))
    every = copies.unionByName(spans.select("t", F.lit(False).alias("whole"), F.struct("a", "z").alias("cut")))
    return every.groupBy("t").agg(F.max("whole").alias("whole"), F.collect_list("cut").alias("cuts"))


def _keep(width: int, names: list[str], at: int):
    """Rows (their columns, whole, cuts): the text without the words of the cuts, and how many words it had and lost."""

    def keep(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            body, whole, cuts = b.column(at), b.column(len(names)), b.column(len(names) + 1)
            total, gone, left = [], [], []
            for x, all_of_it, c in zip(body, whole, cuts, strict=True):
                w = (x.as_py() or "").encode().split()
                n = len(w)
                if c.is_valid or all_of_it.is_valid:
                    dead = np.zeros(n, bool)
                    if all_of_it.as_py():
                        dead[:] = n >= width
                    for s in c.as_py() or []:
                        dead[s["a"] : s["z"]] = True
                    w = [w[i] for i in np.flatnonzero(~dead).tolist()]
                total.append(n)
                gone.append(n - len(w))
                left.append(b" ".join(w).decode())
            cols = list(b.columns[: len(names)])
            cols[at] = pa.array(left, pa.string())
            yield pa.RecordBatch.from_arrays([*cols, pa.array(total, pa.int64()), pa.array(gone, pa.int64())], names=[*names, "total", "gone"])

    return keep


def remove_repeats(docs: DataFrame, text: str = "text", width: int = WIDTH, gram: int = GRAM, hot: int = HOT) -> DataFrame:
    """docs with the words of repeated windows removed (the others joined by one blank), plus n_words and n_removed.

    A word goes if a window of ``width`` words over it also starts anywhere else, in the same
    or another document. All columns stay, whatever their names; null texts become empty, added
    names get underscores if taken; repeated rows are copies of each other like any; an empty
    table gives an empty one.
    """
    wide = [*docs.columns, *added_names(docs, "n_words", "n_removed")]
    text, docs = place(docs, text), numbered(docs)
    names = docs.columns
    spans = stage(repeated_spans(docs, text, width, gram, hot), "spans")
    row = docs.withColumn("t", digest(F.col(text))).join(spans, "t", "left").select(*[F.col(c).cast("string").alias(c) if c == text else F.col(c) for c in names], "whole", "cuts")
    kind = T.StructType([*(T.StructField(f.name, T.StringType() if f.name == text else f.dataType) for f in docs.schema.fields), T.StructField("total", T.LongType()), T.StructField("gone", T.LongType())])
    return row.mapInArrow(_keep(width, names, names.index(text)), kind).toDF(*wide)


def query(spark, d: str) -> DataFrame:
    """Word counts and digest of what is left of every document."""
    kept = remove_repeats(spark.read.parquet(f"{d}/documents.parquet").select("doc_id", "text"))
    return kept.select("doc_id", "n_words", "n_removed", F.sha2("text", 256).alias("kept_sha256"))
