"""SimHash near-dedup with covering bit masks.

Every bit position gets a non-zero vector of radius + 1 bits; for each non-zero vector v the
mask of v keeps the positions whose vectors have an odd overlap with v. Any set of at most
``radius`` positions is orthogonal to some v, so two fingerprints that differ only there
agree under that mask: with 2^(radius+1) - 1 tables no pair within the radius is missed.

A fingerprint has one 64-bit word or several independent ones. With several, each word has
its own tables, and a pair is linked if all words together differ in at most ``accept``
bits; every pair within words * (radius + 1) - 1 bits is found for certain, since one word
then differs in at most radius of them, and most pairs somewhat beyond.

Only distinct fingerprints enter the tables. A bucket with more than BUCKET of them is split
by masks over the positions its own mask leaves out, which is as exact, and once more; what
remains is compared exactly and gives a spanning set of links, never all pairs.

No payable number of such masks covers the distance of texts with a Jaccard similarity of 0.8.
There, tables over random samples of all words' bits give candidates, each with a chance that
holds at any input size, and the candidates' shingle sets decide. The tables come in two
passes: what the first has tied together already needs no more links, so the second only looks
at buckets that hold rows of two groups or more. A large group of near copies, whose members
meet in most tables, is so paid for in the first pass alone, and no link between groups is lost.
"""

from __future__ import annotations

import math
import zlib
from collections.abc import Callable, Iterator
from functools import lru_cache
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ccengine.config import CCConfig
from ccengine.llm.memory import give_back
from ccengine.operators.graph import graph_from_edges
from ccengine.plans.grand_hook import grand_hook
from ccengine.plans.loop import settle
from ccengine.scratch import drop, stage

BITS, BUCKET, LEVELS, SLAB = 64, 256, 2, 1 << 16
TABLES, FIRST, SAMPLE = 192, 64, 24  # sampled tables, those of them in the first pass, and the bits of one
FULL, LEADERS, CROWD = 8, 2, 20_000  # buckets of up to FULL give all pairs, others links to the first LEADERS too; larger than CROWD, they are dealt out
BROADCAST_ROWS = 1_000_000  # documents whose texts are wanted are found by a broadcast up to so many (24 bytes each), else by a shuffle
COMMON, COMMON_PARTS = 22, 16  # shingles are counted in 2^COMMON classes by the first bits of their hashes, added up in so many slices
_ONES = np.uint64(0x0101010101010101)


def bit_counts(h: np.ndarray) -> np.ndarray:
    """How many of the 64-bit hashes have each bit set: byte lanes are summed 255 hashes at a time."""
    total = np.zeros(BITS, np.int64)
    for at in range(0, len(h), SLAB * 255):
        part = h[at : at + SLAB * 255]
        padded = np.zeros(-(-len(part) // 255) * 255, np.uint64)
        padded[: len(part)] = part
        for b in range(8):
            lanes = ((padded >> np.uint64(b)) & _ONES).reshape(-1, 255).sum(axis=1, dtype=np.uint64)
            total[b::8] += lanes.view(np.uint8).reshape(-1, 8).sum(axis=0, dtype=np.int64)
    return total


def fingerprint(text: bytes | None, k: int, n_words: int = 1) -> list[int]:
    """Signed 64-bit SimHash words of k-word shingles, repeats included, of ASCII-lower-cased blank-parted words.

    Fewer words than k: the one shingle of all of them; no word: 0. A bit is 1 if more than
    half of the hashes have it. The first word takes XXH64 (seed 42), further ones a
    bijection of it.
    """
    from xxhash import xxh64_intdigest

    w = (text or b"").lower().split()
    if not w:
        return [0] * n_words
    k = min(k, len(w))
    n = len(w) - k + 1
    grams = map(b" ".join, zip(*[w[i:] for i in range(k)], strict=False))
    h = np.fromiter(map(xxh64_intdigest, grams, repeat(42)), np.uint64, n)
    out = []
    for _ in range(n_words):
        bits = (2 * bit_counts(h) > n).astype(np.uint8)
        out.append(int(np.packbits(bits, bitorder="little").view(np.int64)[0]))
        if n_words > 1:
            h = h + np.uint64(0x9E3779B97F4A7C15)
            h = (h ^ (h >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
            h = (h ^ (h >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
            h ^= h >> np.uint64(31)
    return out


def fingerprints(text: Column, k: int = 3, n_words: int = 1) -> Column:
    """fingerprint() of a text column."""

    @F.arrow_udf("array<long>")
    def prints(t: pa.Array) -> pa.Array:
        return pa.array([fingerprint(x.as_py(), k, n_words) for x in t], pa.list_(pa.int64()))

    return prints(text.cast("binary"))


def covering_masks(positions: list[int], radius: int) -> list[int]:
    """Masks over the given bit positions so that any two words that differ in at most radius of them agree under one."""
    vectors = (1 << (radius + 1)) - 1
    code = {p: 1 + i % vectors for i, p in enumerate(positions)}
    return [sum(1 << p for p in positions if (code[p] & v).bit_count() & 1) for v in range(1, vectors + 1)]


def _signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


@lru_cache(maxsize=50_000)
def masks_of(path: int, level: int, radius: int) -> tuple[int, tuple[int, ...], tuple[int, ...]]:
    """(word, positions left, masks over them) of a table's path.

    A path of level 0 is word * (2^(radius+1) - 1) + mask; each cut multiplies by that number
    and adds the number of the mask.
    """
    width = (1 << (radius + 1)) - 1
    if level == 0:
        word, positions, digit = path // width, list(range(BITS)), path % width
    else:
        word, kept, _ = masks_of(path // width, level - 1, radius)
        positions, digit = list(kept), path % width
    mask = covering_masks(positions, radius)[digit]
    left = tuple(i for i in positions if not mask >> i & 1)
    return word, left, tuple(covering_masks(list(left), radius))


def _cut(level: int, radius: int):
    """Arrow function over rows (path, key, id, words) of crowded buckets: (path, key, id) under each mask over the positions left."""
    from xxhash import xxh64_intdigest

    width = (1 << (radius + 1)) - 1

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for lo in range(0, whole.num_rows, 500):
                b = whole.slice(lo, 500)
                paths, keys, ids = [], [], []
                for path, key, i, words in zip(*(c.to_pylist() for c in b.columns), strict=True):
                    word, _, masks = masks_of(path, level, radius)
                    v = words[word] & ((1 << 64) - 1)
                    for j, m in enumerate(masks):
                        paths.append(path * width + j)
                        keys.append(_signed(xxh64_intdigest(b"%d:%d" % (key, v & m))))
                        ids.append(i)
                yield pa.RecordBatch.from_pydict({"path": pa.array(paths, pa.int64()), "key": pa.array(keys, pa.int64()), "id": pa.array(ids, pa.int64())})

    return cut


def _distance(g: list[np.ndarray], i: int | np.ndarray, j: np.ndarray) -> np.ndarray:
    return sum(np.bitwise_count(x[i] ^ x[j]).astype(np.int16) for x in g)


def bucket_links(g: list[np.ndarray], accept: int) -> list[tuple[int, int]]:
    """Links that join what pairs within accept bits join in one bucket; g: the words' columns.

    Leaders take the free rows around them. Rows of two leaders can only be near if the
    leaders are within three times accept; such groups, if still apart, are compared in
    full, row against group, until a link joins them.
    """
    n = len(g[0])
    free, groups, links = np.arange(n), [], []
    while len(free):
        near = _distance(g, free[0], free) <= accept
        groups.append(free[near])
        links += [(int(x), int(free[0])) for x in free[near][1:]]
        free = free[~near]
    up = list(range(len(groups)))

    def find(x: int) -> int:
        while up[x] != x:
            up[x] = up[up[x]]
            x = up[x]
        return x

    heads = np.array([x[0] for x in groups])
    for a in range(1, len(groups)):
        for b in np.flatnonzero(_distance(g, heads[a], heads[:a]) <= 3 * accept).tolist():
            if find(a) == find(b):
                continue
            small, large = sorted((groups[a], groups[b]), key=len)
            for x in small.tolist():
                hit = np.flatnonzero(_distance(g, x, large) <= accept)
                if len(hit):
                    links.append((x, int(large[hit[0]])))
                    up[find(a)] = find(b)
                    break
    return links


def _links(n_words: int, accept: int, solver=bucket_links):
    """Arrow function over rows (path, key, id, words) sorted by path, key and id: links (src, dst)
    of ids that solver finds in each bucket, by default such that span its components."""

    def link(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] | None = None

        def solve(cols: list[np.ndarray], cuts: np.ndarray) -> pa.RecordBatch:
            ids, g, a, b = cols[2], cols[3:], [], []
            sizes = np.diff(cuts)
            two = cuts[:-1][sizes == 2]
            two = two[sum(np.bitwise_count(x[two] ^ x[two + 1]).astype(np.int16) for x in g) <= accept]
            a.append(ids[two])
            b.append(ids[two + 1])
            for s, n in zip(cuts[:-1][sizes > 2].tolist(), sizes[sizes > 2].tolist(), strict=True):
                if found := solver([w[s : s + n] for w in g], accept):
                    x, y = np.array(found).T
                    a.append(ids[s + x])
                    b.append(ids[s + y])
            return pa.RecordBatch.from_pydict({"src": np.concatenate(a), "dst": np.concatenate(b)})

        for batch in batches:
            if not batch.num_rows:
                continue
            flat = batch.column(3).flatten().to_numpy(zero_copy_only=False).view(np.uint64).reshape(-1, n_words)
            cols = [batch.column(i).to_numpy(zero_copy_only=False) for i in range(3)] + [np.ascontiguousarray(flat[:, j]) for j in range(n_words)]
            if held is not None:
                cols = [np.concatenate([h, x]) for h, x in zip(held, cols, strict=True)]
            edge = np.flatnonzero((cols[0][1:] != cols[0][:-1]) | (cols[1][1:] != cols[1][:-1])) + 1
            if len(edge):
                yield solve([c[: edge[-1]] for c in cols], np.concatenate([[0], edge]))
                cols = [c[edge[-1] :] for c in cols]
            held = cols
        if held is not None:
            yield solve(held, np.array([0, len(held[0])]))
        del held
        give_back()

    return link


def spread(prints: DataFrame) -> DataFrame:
    """prints over as many partitions as a shuffle has: their rows are few and small, but each becomes one a table."""
    return prints.repartition(int(prints.sparkSession.conf.get("spark.sql.shuffle.partitions")))


def near_links(prints: DataFrame, n_words: int, radius: int, accept: int, bucket: int = BUCKET) -> DataFrame:
    """(src, dst) ids of fingerprints near each other or tied through such, spanning all components.

    prints(id, words): distinct fingerprints. Buckets above ``bucket`` are cut anew, at most
    LEVELS times; with one word and radius 3 a bucket then has at most 2^8 rows.
    """
    tables = covering_masks(list(range(BITS)), radius)
    keys = F.posexplode(F.array(*[F.element_at("words", j + 1).bitwiseAND(F.lit(_signed(m))) for j in range(n_words) for m in tables])).alias("path", "key")
    rows = spread(prints).select("id", keys).select(F.col("path").cast("long").alias("path"), "key", "id")
    out: DataFrame | None = None
    for level in range(LEVELS + 1):
        size = rows.groupBy("path", "key").agg(F.count("*").alias("n")).where("n > 1")
        size = stage(size, "sizes")  # stored, so that both sides of the join are exchanged and large buckets can be split
        seen, stats = settle(rows.join(size.hint("merge"), ["path", "key"]), CCConfig(), {"heavy": F.count_if(F.col("n") > bucket)}, "tables")
        light = seen if level == LEVELS else seen.where(F.col("n") <= bucket)
        full = lambda df: df.select("path", "key", "id").join(prints, "id").select("path", "key", "id", "words")
        found = full(light).repartition("path", "key").sortWithinPartitions("path", "key", "id").mapInArrow(_links(n_words, accept), "src long, dst long")
        out = found if out is None else out.unionByName(found)
        if not stats["heavy"]:
            break
        rows = full(seen.where(F.col("n") > bucket)).mapInArrow(_cut(level, radius), "path long, key long, id long")
    return out


def thinned(links: DataFrame) -> DataFrame:
    """Fewer links (src, dst) with the same components.

    The tables tie one fingerprint to several leaders, one a bucket. Each keeps its least
    leader, and its other leaders are tied to that one instead; as leaders are few, most of
    those links coincide.
    """
    down = links.where("src <> dst").select(F.greatest("src", "dst").alias("src"), F.least("src", "dst").alias("dst")).distinct()
    least = down.groupBy("src").agg(F.min("dst").alias("low"))
    both = down.join(least, "src").select(F.inline(F.array(F.struct("src", F.col("low").alias("dst")), F.struct(F.col("dst").alias("src"), F.col("low").alias("dst")))))
    return both.where("src <> dst").distinct()


def sampled_keys(words: Column, n_words: int, tables: range) -> Column:
    """For each table the SAMPLE bits it reads, as one number. A table's bits depend on its number alone."""
    at = np.concatenate([np.random.default_rng([11, t]).choice(BITS * n_words, SAMPLE, replace=False) for t in tables])

    @F.arrow_udf("array<int>")
    def keys(w: pa.Array) -> pa.Array:
        bits = np.unpackbits(np.ascontiguousarray(w.flatten().to_numpy(zero_copy_only=False)).view(np.uint8).reshape(len(w), -1), axis=1)
        out = np.empty((len(w), len(tables)), np.int32)
        for lo in range(0, len(w), 500):
            b = np.packbits(bits[lo : lo + 500, at].reshape(-1, len(tables), SAMPLE), axis=2).astype(np.int32)
            out[lo : lo + 500] = b[:, :, 0] << 16 | b[:, :, 1] << 8 | b[:, :, 2]
        return pa.ListArray.from_arrays(pa.array(np.arange(len(w) + 1, dtype=np.int32) * len(tables)), pa.array(out.ravel()))

    return keys(words)


def candidate_links(g: list[np.ndarray], accept: int) -> list[tuple[int, int]]:
    """Pairs within accept bits of one bucket: all of a small one, else those of bucket_links and those with the first rows."""
    n = len(g[0])
    links = bucket_links(g, accept) if n > FULL else []
    for i in range(n if n <= FULL else LEADERS):
        links += [(i + 1 + int(x), i) for x in np.flatnonzero(_distance(g, i, np.arange(i + 1, n)) <= accept)]
    return links


def sampled_links(prints: DataFrame, n_words: int, accept: int, tables: range, crowd: int = CROWD) -> DataFrame:
    """(src, dst) candidates within accept bits, src above dst, that agree in all bits of some table.

    prints(id, words, group): distinct fingerprints; buckets of one group are left out. Rows of
    a bucket of more than crowd are dealt over blocks of about that size, in each table anew, so
    no task holds a bucket that grows with the data; what two blocks part meets in other tables.
    """
    rows = spread(prints).select("id", "group", F.posexplode(sampled_keys(F.col("words"), n_words, tables)).alias("path", "key"))
    size = rows.groupBy("path", "key").agg(F.count("*").alias("n"), F.min("group").alias("lo"), F.max("group").alias("hi")).where("lo < hi")
    size = stage(size.select("path", "key", "n"), "sizes")  # stored, so that both sides of the join are exchanged and large buckets can be split
    block = F.pmod(F.xxhash64("id", "path"), F.ceil(F.col("n") / crowd))
    seen = rows.join(size.hint("merge"), ["path", "key"]).select((F.col("path") + F.lit(1 << 20) * block).alias("path"), F.col("key").cast("long").alias("key"), "id")
    seen = stage(seen, "tables")
    full = seen.join(prints, "id").select("path", "key", "id", "words").repartition("path", "key").sortWithinPartitions("path", "key", "id")
    links = full.mapInArrow(_links(n_words, accept, candidate_links), "src long, dst long").where("src <> dst")
    return links.select(F.greatest("src", "dst").alias("src"), F.least("src", "dst").alias("dst")).distinct()


def shingle_sets(text: Column, k: int) -> Column:
    """64-bit hashes of the distinct shingles that fingerprint() counts."""
    from xxhash import xxh64_intdigest

    @F.arrow_udf("array<long>")
    def sets(t: pa.Array) -> pa.Array:
        out = []
        for x in t:
            w = (x.as_py() or b"").lower().split()
            n = min(k, len(w))
            out.append([_signed(xxh64_intdigest(g, 42)) for g in set(map(b" ".join, zip(*[w[i:] for i in range(n)], strict=False)))])
        return pa.array(out, pa.list_(pa.int64()))

    return sets(text.cast("binary"))


def similar_links(links: DataFrame, sets: DataFrame, min_sim: float) -> DataFrame:
    """Those of links(src, dst) whose sets(fp, set) have a Jaccard similarity of min_sim or more."""
    j = links.join(sets.select(F.col("fp").alias("src"), F.col("set").alias("_a")).hint("merge"), "src").join(sets.select(F.col("fp").alias("dst"), F.col("set").alias("_b")).hint("merge"), "dst")
    j = j.select("src", "dst", F.size(F.array_intersect("_a", "_b")).alias("_c"), (F.size("_a") + F.size("_b")).alias("_n"))
    return j.where(F.col("_c") / (F.col("_n") - F.col("_c")) >= min_sim).select("src", "dst")


def commonness(docs: DataFrame, text: str, k: int) -> np.ndarray:
    """How often the shingles of docs fall into each of 2^COMMON classes of their hashes, on a scale of 256 steps a doubling.

    A task sends its counts packed and in COMMON_PARTS slices, so no task adds up more than a slice of all.
    """
    from xxhash import xxh64_intdigest

    width = (1 << COMMON) // COMMON_PARTS

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total, held, size = np.zeros(1 << COMMON, np.uint32), [], 0
        for batch in batches:
            for x in batch.column(0):
                w = (x.as_py() or b"").lower().split()
                n = min(k, len(w))
                if n:
                    m = len(w) - n + 1
                    held.append(np.fromiter(map(xxh64_intdigest, map(b" ".join, zip(*[w[i:] for i in range(n)], strict=False)), repeat(42)), np.uint64, m) >> np.uint64(64 - COMMON))
                    size += m
                if size >= 1 << COMMON:
                    total += np.bincount(np.concatenate(held).astype(np.int64), minlength=1 << COMMON).astype(np.uint32)
                    held, size = [], 0
        if held:
            total += np.bincount(np.concatenate(held).astype(np.int64), minlength=1 << COMMON).astype(np.uint32)
        parts = [i for i in range(COMMON_PARTS) if total[i * width : (i + 1) * width].any()]
        yield pa.RecordBatch.from_pydict({"part": pa.array(parts, pa.int32()), "counts": pa.array([zlib.compress(total[i * width : (i + 1) * width].tobytes(), 1) for i in parts], pa.binary())})
        del total
        give_back()

    def add(t: pa.Table) -> pa.Table:
        total = np.zeros(width, np.int64)
        for x in t.column("counts"):
            total += np.frombuffer(zlib.decompress(x.as_py()), np.uint32)
        steps = (256 * np.log2(1 + total)).astype(np.uint16)
        return pa.table({"part": pa.array([t.column("part")[0].as_py()], pa.int32()), "steps": pa.array([zlib.compress(steps.tobytes(), 1)], pa.binary())})

    sent = docs.select(F.col(text).cast("binary")).mapInArrow(count, "part int, counts binary")
    out = np.zeros(1 << COMMON, np.uint16)
    for r in sent.groupBy("part").applyInArrow(add, "part int, steps binary").collect():
        out[r.part * width : (r.part + 1) * width] = np.frombuffer(zlib.decompress(r.steps), np.uint16)
    return out


def prefixes(text: Column, k: int, min_sim: float, common: np.ndarray) -> Column:
    """The size n of the shingle set of shingle_sets() and its n - ceil(min_sim n) + 1 rarest hashes, rarest first.

    Rarer is what has the smaller commonness(), then the smaller hash. The order is one for all sets, so two sets of that similarity share one of these.
    """
    from xxhash import xxh64_intdigest

    @F.arrow_udf("array<long>")
    def rarest(t: pa.Array) -> pa.Array:
        out = []
        for x in t:
            w = (x.as_py() or b"").lower().split()
            n = min(k, len(w))
            grams = set(map(b" ".join, zip(*[w[i:] for i in range(n)], strict=False)))
            h = np.unique(np.fromiter((xxh64_intdigest(g, 42) for g in grams), np.uint64, len(grams)))
            h = h[np.argsort(common[(h >> np.uint64(64 - COMMON)).astype(np.int64)], kind="stable")].view(np.int64)
            out.append(np.concatenate([[len(h)], h[: len(h) - math.ceil(len(h) * min_sim - 1e-9) + 1 if len(h) else 0]]))
        return pa.array(out, pa.list_(pa.int64()))

    return rarest(text.cast("binary"))


def meetings(groups: DataFrame, heads: DataFrame, min_sim: float) -> DataFrame:
    """(src, dst, need, left), a row for each hash at which two sets of two groups meet and can still share as many as they need to.

    groups(fp, group); heads(fp, set): prefixes(). Hashes found in one set, then those in one group alone, are left
    out before any pair is made, so a large group of near copies costs a row a hash. A pair that needs an overlap of
    o shares one of the first n - o + 1 of each set of n, so it only meets there; being the rarest, few sets have them.
    """
    rows = heads.where(F.size("set") > 1).select("fp", F.col("set")[0].alias("n"), F.posexplode(F.slice("set", 2, 1 << 30)).alias("at", "s"))
    by = Window.partitionBy("s")
    twice = stage(rows.withColumn("_c", F.count("*").over(by)).where("_c > 1").drop("_c"), "twice")
    owned = twice.join(groups.hint("merge"), "fp").withColumn("_lo", F.min("group").over(by)).withColumn("_hi", F.max("group").over(by))
    held = stage(owned.where("_lo < _hi").drop("_lo", "_hi"), "parted")
    drop(twice)
    a, b = held.alias("a"), held.alias("b")
    fit = (F.col("b.n") >= F.col("a.n") * min_sim - 1e-9) & (F.col("a.n") >= F.col("b.n") * min_sim - 1e-9)
    need = F.ceil((F.col("a.n") + F.col("b.n")) * (min_sim / (1 + min_sim)) - 1e-9)
    early = (F.col("a.at") <= F.col("a.n") - need) & (F.col("b.at") <= F.col("b.n") - need)
    pairs = a.join(b.hint("merge"), "s").where((F.col("a.group") != F.col("b.group")) & (F.col("a.fp") > F.col("b.fp")) & fit & early)
    left = F.least(F.col("a.n") - F.col("a.at"), F.col("b.n") - F.col("b.at")) - 1
    out = pairs.select(F.col("a.fp").alias("src"), F.col("b.fp").alias("dst"), need.alias("need"), left.alias("left"))
    out.staged_path = held.staged_path  # for drop()
    return out


def missed_links(groups: DataFrame, heads: DataFrame, min_sim: float) -> DataFrame:
    """(src, dst), src above dst: all pairs of two groups that can have a Jaccard similarity of min_sim.

    What a pair shares is what meets, and after the last of that no more than either set has left.
    """
    met = meetings(groups, heads, min_sim)
    seen = met.groupBy("src", "dst", "need").agg(F.count("*").alias("c"), F.min("left").alias("left"))
    out = stage(seen.where("c + left >= need").select("src", "dst"), "missed")
    drop(met)
    return out


def sets_of(nodes: DataFrame, classes: DataFrame, docs: DataFrame, id_col: str, text: str, k: int, made: Callable[[Column, int], Column] = shingle_sets) -> DataFrame:
    """(fp, set) of the fingerprints nodes(fp): the shingle set of the text that stands for each, or what else is made of it. classes(fp, rep): its id and hash."""
    want = stage(classes.join(nodes, "fp").select("fp", F.col("rep.doc_id").alias("_i"), F.col("rep.hash").alias("_t")), "wanted")
    found = F.broadcast(want) if want.count() <= BROADCAST_ROWS else want
    own = docs.select(F.col(id_col).alias("_j"), F.xxhash64(text).alias("_u"), F.col(text).alias("_x"))
    sets = own.join(found, F.col("_i").eqNullSafe(F.col("_j")) & (F.col("_t") == F.col("_u"))).select("fp", made(F.col("_x"), k).alias("set"))
    sets = stage(sets.dropDuplicates(["fp"]), "sets")
    drop(want)
    return sets


def _ends(links: DataFrame) -> DataFrame:
    return links.select(F.explode(F.array("src", "dst")).alias("fp")).distinct()


def across(links: DataFrame, lab: DataFrame) -> DataFrame:
    """Those of links(src, dst) whose ends have different labels in lab(fp, group), or none."""
    j = links.join(lab.toDF("src", "_p").hint("merge"), "src", "left").join(lab.toDF("dst", "_q").hint("merge"), "dst", "left")
    return j.where(F.coalesce("_p", "src") != F.coalesce("_q", "dst")).select("src", "dst").distinct()


def verified_edges(classes: DataFrame, docs: DataFrame, id_col: str, text: str, k: int, n_words: int, accept: int, min_sim: float, tables: int = TABLES, first: int = FIRST, crowd: int = CROWD) -> DataFrame:
    """Edges (src, dst) with the components that all pairs with a Jaccard similarity of min_sim have.

    classes(fp, words, rep): a document id and text hash of each fingerprint. Of the first
    pass, each fingerprint's link to its least neighbour is tried, then the others where they
    join two groups made so; thus a large group of near copies is not compared pair by pair. The
    second pass has the groups that all links of the first make. What the tables, their distance and
    their buckets have missed is found by the rarest shingles of the sets, between groups alone.
    """
    nodes = classes.select(F.col("fp").alias("id"), "words")
    one = stage(sampled_links(nodes.withColumn("group", F.col("id")), n_words, accept, range(min(first, tables)), crowd), "candidates")
    least = stage(one.groupBy("src").agg(F.min("dst").alias("dst")), "least")
    sets = sets_of(_ends(one), classes, docs, id_col, text, k)
    sure = stage(similar_links(least, sets, min_sim), "edges")
    lab = stage(grand_hook(graph_from_edges(sure)).labels.toDF("fp", "group"), "labels")
    rest = stage(across(one.join(least.toDF("src", "_low").hint("merge"), "src").where("dst <> _low").select("src", "dst"), lab), "across")
    edges = stage(sure.unionByName(similar_links(rest, sets, min_sim)), "edges")
    for used in (one, least, lab, rest, sure):
        drop(used)
    if tables > first:
        before, lab = edges, stage(grand_hook(graph_from_edges(edges)).labels.toDF("fp", "group"), "labels")
        grouped = stage(nodes.join(lab.withColumnRenamed("fp", "id"), "id", "left").select("id", "words", F.coalesce("group", "id").alias("group")), "groups")
        rest = stage(across(sampled_links(grouped, n_words, accept, range(first, tables), crowd), lab), "across")
        more = sets_of(_ends(rest).join(sets, "fp", "left_anti"), classes, docs, id_col, text, k)
        edges = stage(before.unionByName(similar_links(rest, sets.unionByName(more), min_sim)), "edges")
        for used in (before, lab, grouped, rest, more):
            drop(used)
    before, lab = edges, grand_hook(graph_from_edges(edges)).labels.toDF("fp", "group")
    groups = stage(classes.join(lab, "fp", "left").select("fp", F.coalesce("group", "fp").alias("group")), "groups")
    common = commonness(docs, text, k)
    heads = sets_of(groups.select("fp"), classes, docs, id_col, text, k, lambda c, k: prefixes(c, k, min_sim, common))
    rest = missed_links(groups, heads, min_sim)
    drop(heads)
    more = sets_of(_ends(rest).join(sets, "fp", "left_anti"), classes, docs, id_col, text, k)
    edges = stage(before.unionByName(similar_links(rest, sets.unionByName(more), min_sim)), "edges")
    for used in (before, groups, rest, more, sets):
        drop(used)
    return edges


def _solved(docs: DataFrame, id_col: str, text: str, k: int, radius: int, n_words: int, accept: int, bucket: int, min_sim: float | None, **tables: int) -> tuple[DataFrame, DataFrame]:
    """prints(doc_id, fp, words[, hash]), a row a document, and grouped(fp, least[, rep], group), a row a fingerprint.

    least is the smallest id of a fingerprint, rep the (id, text hash) of one of its rows, one
    with an id if there is one; group names the component of fingerprints.
    """
    exact = min_sim is not None
    words = docs.select(F.col(id_col).alias("doc_id"), F.xxhash64(text).alias("hash"), fingerprints(F.col(text), k, n_words).alias("words"))
    fp = F.element_at("words", 1) if n_words == 1 else F.xxhash64("words")
    prints = stage(words.select("doc_id", fp.alias("fp"), "words", *["hash"] * exact), "prints")
    parts = [F.min("doc_id").alias("least"), F.min("words").alias("words")]
    if exact:
        row = F.struct("doc_id", "hash")
        parts.append(F.coalesce(F.min(F.when(F.col("doc_id").isNotNull(), row)), F.min(row)).alias("rep"))
    classes = stage(prints.groupBy("fp").agg(*parts), "classes")
    if exact:
        edges = verified_edges(classes, docs, id_col, text, k, n_words, accept, min_sim, **tables)
    else:
        links = stage(near_links(classes.select(F.col("fp").alias("id"), "words"), n_words, radius, accept, bucket), "links")
        edges = stage(thinned(links), "edges")
        drop(links)
    lab = grand_hook(graph_from_edges(edges)).labels.toDF("fp", "group")
    grouped = stage(classes.join(lab, "fp", "left").select("fp", "least", *["rep"] * exact, F.coalesce("group", "fp").alias("group")), "grouped")
    drop(edges)
    drop(classes)
    return prints, grouped


def near_components(docs: DataFrame, id_col: str = "doc_id", text: str = "text", k: int = 3, radius: int = 3, n_words: int = 1, accept: int | None = None, bucket: int = BUCKET, min_sim: float | None = None, **tables: int) -> DataFrame:
    """(doc_id, fp, component_id) of every row: fingerprint and the smallest id reachable over links.

    fp is the fingerprint, or with several words a 64-bit hash of them. accept None: radius.
    Rows with equal fingerprints are one class from the start. Null and blank texts have
    fingerprint 0 and link like others. Null ids never are a component's name unless it has
    no other. Repeated rows each get their row. An empty table gives an empty one. With
    min_sim, links come from sampled tables and need a Jaccard similarity of min_sim.
    """
    prints, grouped = _solved(docs, id_col, text, k, radius, n_words, radius if accept is None else accept, bucket, min_sim, **tables)
    names = stage(grouped.groupBy("group").agg(F.min("least").alias("component_id")), "names")
    named = stage(grouped.join(names.hint("merge"), "group").select("fp", "component_id"), "named")
    return prints.select("doc_id", "fp").join(named, "fp").select("doc_id", "fp", "component_id")


def keep_one(docs: DataFrame, id_col: str = "doc_id", text: str = "text", k: int = 5, n_words: int = 4, accept: int = 52, min_sim: float = 0.8, **tables: int) -> DataFrame:
    """docs with one row of each component: that of its smallest id, null ids last.

    Links are pairs whose 5-word shingle sets have a Jaccard similarity of 0.8 or more. At 0.8
    the cosine of the counts is 0.89, so 39 of 256 bits differ on average and 52 seldom; such a
    pair meets in one of the tables with a chance of 0.97; the pairs between groups that do not are found
    by the rarest shingles of their sets, so none is lost.

    A row is known by its id and its text together, so rows without an id, and rows that share
    one, go only if their text has a near copy that stays; of rows equal in both, one stays.
    """
    prints, grouped = _solved(docs, id_col, text, k, 0, n_words, accept, BUCKET, min_sim, **tables)
    least = F.min(F.struct(F.col("rep.doc_id").isNull().alias("z"), F.col("rep.doc_id").alias("i"), F.col("rep.hash").alias("t"))).alias("r")
    reps = stage(grouped.groupBy("group").agg(least).select(F.col("r.i").alias("_i"), F.col("r.t").alias("_t")), "keep")
    same = lambda i, t: F.col(i).eqNullSafe(F.col("_i")) & F.col(t).eqNullSafe(F.col("_t"))
    twice = prints.join(reps, same("doc_id", "hash"), "left_semi").count() > reps.count()
    packed = docs.select(F.struct("*").alias("_row"), F.col(id_col).alias("_key"), F.xxhash64(text).alias("_hash"))
    kept = packed.join(reps, same("_key", "_hash"), "left_semi")
    if twice:  # rows equal in id and text
        kept = kept.dropDuplicates(["_key", "_hash"])
    return kept.select("_row.*")


def query(spark, d: str) -> DataFrame:
    """Fingerprint and component of every document."""
    c = near_components(spark.read.parquet(f"{d}/documents.parquet").select("doc_id", "text"))
    return c.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
