"""Experiment graphs made from the given tables. Each builder takes (spark, sf_dir) and gives a Graph.

Bipartite graphs share one id space by arithmetic (order 2k, part/customer/supplier 2k+1;
geography 4k..4k+3; conversation turn 1000*conv+turn). Strings get negative ids from 52 bits
of their MD5, so they never meet table keys and need no global numbering.
"""

from __future__ import annotations

import math
from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ccengine.operators.graph import Graph, graph_from_edges
from ccengine.scratch import drop, stage
from ccengine.sources.tables import load_table


def string_id(c: Column) -> Column:
    """Negative id of a string: -1 minus the first 13 hex digits of its MD5."""
    return F.lit(-1) - F.conv(F.substring(F.md5(c.cast("binary")), 1, 13), 16, 10).cast("long")


def _edges(df: DataFrame, a: Column, b: Column) -> DataFrame:
    return df.select(a.cast("long").alias("src"), b.cast("long").alias("dst"))


def _ids(*parts: DataFrame) -> DataFrame:
    out = parts[0].toDF("id")
    for p in parts[1:]:
        out = out.unionByName(p.toDF("id"))
    return out


def order_customer(spark: SparkSession, d: str) -> Graph:
    """Order to its customer; all customers kept."""
    o, c = load_table(spark, d, "orders"), load_table(spark, d, "customer")
    e = _edges(o, 2 * F.col("o_orderkey"), 2 * F.col("o_custkey") + 1)
    return graph_from_edges(e, _ids(o.select(2 * F.col("o_orderkey")), c.select(2 * F.col("c_custkey") + 1)))


def geo(spark: SparkSession, d: str) -> Graph:
    """Region, nation, customer and supplier tree."""
    k = lambda c, r: 4 * F.col(c).cast("long") + r
    n, r, c, s = (load_table(spark, d, t) for t in ("nation", "region", "customer", "supplier"))
    e = _edges(n, k("n_nationkey", 0), k("n_regionkey", 1))
    e = e.unionByName(_edges(c, k("c_custkey", 2), k("c_nationkey", 0))).unionByName(_edges(s, k("s_suppkey", 3), k("s_nationkey", 0)))
    return graph_from_edges(e, _ids(n.select(k("n_nationkey", 0)), r.select(k("r_regionkey", 1)), c.select(k("c_custkey", 2)), s.select(k("s_suppkey", 3))))


def part_supplier(spark: SparkSession, d: str) -> Graph:
    """Parts and the suppliers that shipped them."""
    return graph_from_edges(_edges(load_table(spark, d, "lineitem"), 2 * F.col("l_partkey"), 2 * F.col("l_suppkey") + 1))


def order_part(spark: SparkSession, d: str, min_quantity: int = 0) -> Graph:
    """Orders and their parts, from line items of at least min_quantity."""
    li = load_table(spark, d, "lineitem").where(F.col("l_quantity") >= min_quantity)
    return graph_from_edges(_edges(li, 2 * F.col("l_orderkey"), 2 * F.col("l_partkey") + 1))


def copurchase(spark: SparkSession, d: str) -> Graph:
    """Parts bought in one order."""
    li = load_table(spark, d, "lineitem").select("l_orderkey", "l_partkey").distinct()
    pairs = li.alias("a").join(li.alias("b"), "l_orderkey").where("a.l_partkey < b.l_partkey")
    return graph_from_edges(_edges(pairs, F.col("a.l_partkey"), F.col("b.l_partkey")), load_table(spark, d, "part").select("p_partkey"))


def customer_block(spark: SparkSession, d: str, width: float = 100.0) -> Graph:
    """Customers of one nation and segment whose balances differ by at most width: a band join
    rewritten as an equi-join on bins (own bin and the next)."""
    c = load_table(spark, d, "customer").withColumn("bin", F.floor(F.col("c_acctbal") / width))
    probe = c.withColumn("bin", F.explode(F.array("bin", F.col("bin") + 1)))
    keys = ["c_nationkey", "c_mktsegment", "bin"]
    pairs = c.alias("a").join(probe.alias("b"), keys).where((F.col("a.c_custkey") != F.col("b.c_custkey")) & (F.abs(F.col("a.c_acctbal") - F.col("b.c_acctbal")) <= width))
    return graph_from_edges(_edges(pairs, F.col("a.c_custkey"), F.col("b.c_custkey")), c.select("c_custkey"))


def _chain(df: DataFrame, key: str | None, order: list[str], node: str) -> DataFrame:
    w = Window.partitionBy(key).orderBy(*order) if key else Window.orderBy(*order)
    return df.withColumn("_prev", F.lag(node).over(w))


def event_user_chain(spark: SparkSession, d: str) -> Graph:
    """Each event to the event before it of the same user."""
    ev = load_table(spark, d, "events")
    return graph_from_edges(_edges(_chain(ev, "user_id", ["ts", "event_id"], "event_id"), F.col("event_id"), F.col("_prev")), ev.select("event_id"))


def event_session(spark: SparkSession, d: str, hours: int = 6) -> Graph:
    """The same, if it is at most so many hours back."""
    ev = load_table(spark, d, "events")
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    near = _chain(ev, "user_id", ["ts", "event_id"], "event_id").withColumn("_t", F.lag("ts").over(w)).where(F.col("ts") <= F.col("_t") + F.expr(f"INTERVAL {int(hours)} HOURS"))
    return graph_from_edges(_edges(near, F.col("event_id"), F.col("_prev")), ev.select("event_id"))


def event_path(spark: SparkSession, d: str) -> Graph:
    """Each event to the one before it: a path of all events, the worst diameter.

    Links inside a day are made per day; the first event of a day is tied to the last one of
    the day before, over one row a day, so no task sorts all events.
    """
    ev = load_table(spark, d, "events").select("event_id", "ts", F.to_date("ts").alias("day"))
    inner = _edges(_chain(ev, "day", ["ts", "event_id"], "event_id"), F.col("event_id"), F.col("_prev"))
    ends = ev.groupBy("day").agg(F.min(F.struct("ts", "event_id")).alias("a"), F.max(F.struct("ts", "event_id")).alias("z"))
    outer = _edges(ends.withColumn("_prev", F.lag("z.event_id").over(Window.orderBy("day"))), F.col("a.event_id"), F.col("_prev"))
    return graph_from_edges(inner.unionByName(outer), ev.select("event_id"))


def conversation(spark: SparkSession, d: str) -> Graph:
    """Each turn to the turn before it."""
    t = load_table(spark, d, "conversations").select("conv_id", (1000 * F.col("conv_id") + F.col("turn")).alias("id"))
    return graph_from_edges(_edges(_chain(t, "conv_id", ["id"], "id"), F.col("id"), F.col("_prev")), t.select("id"))


def doc_exact(spark: SparkSession, d: str) -> Graph:
    """Documents of one text, each tied to the smallest id among them."""
    docs = load_table(spark, d, "documents").select("doc_id", F.sha2("text", 256).alias("h"))
    least = docs.groupBy("h").agg(F.min("doc_id").alias("m"))
    return graph_from_edges(_edges(docs.join(least, "h"), F.col("doc_id"), F.col("m")), docs.select("doc_id"))


def doc_lines(spark: SparkSession, d: str, max_docs: int | None = None) -> Graph:
    """Documents that share a trimmed line of 20 characters or more found in 2 to max_docs documents (None: any number)."""
    docs = load_table(spark, d, "documents")
    lines = docs.select("doc_id", F.explode(F.split("text", "\n")).alias("l")).select("doc_id", F.trim("l").alias("l")).where(F.length("l") >= 20).distinct()
    g = lines.groupBy("l").agg(F.min("doc_id").alias("m"), F.count("*").alias("n")).where(f"n between 2 and {max_docs}" if max_docs else "n > 1")
    return graph_from_edges(_edges(lines.join(g, "l"), F.col("doc_id"), F.col("m")), docs.select("doc_id"))


def shingle_sets(docs: DataFrame, k: int = 5) -> DataFrame:
    """(doc_id, s) distinct k-word shingles of lower-cased words."""
    w = docs.select("doc_id", F.filter(F.split(F.lower("text"), r"\s+"), lambda x: x != "").alias("w"))
    grams = F.transform(F.sequence(F.lit(1), F.size("w") - (k - 1)), lambda i: F.array_join(F.slice("w", i, k), " "))
    return w.where(F.size("w") >= k).select("doc_id", F.explode(F.array_distinct(grams)).alias("s"))


def doc_jaccard(spark: SparkSession, d: str, min_sim: float = 0.5, max_df: int | None = None) -> Graph:
    """Documents whose sets of 5-word shingles (those in at most max_df documents; None: all) reach a Jaccard of min_sim."""
    docs = load_table(spark, d, "documents")
    if max_df is None:
        return graph_from_edges(_edges(jaccard_edges(hashed_sets(docs), min_sim), F.col("x"), F.col("y")), docs.select("doc_id"))
    s = shingle_sets(docs)
    rare = s.join(s.groupBy("s").agg(F.count("*").alias("df")).where(F.col("df") <= max_df), "s").select("doc_id", F.xxhash64("s").alias("s"))
    n = rare.groupBy("doc_id").agg(F.count("*").alias("n"))
    common = rare.alias("a").join(rare.alias("b"), "s").where("a.doc_id < b.doc_id").groupBy(F.col("a.doc_id").alias("x"), F.col("b.doc_id").alias("y")).agg(F.count("*").alias("c"))
    p = common.join(n.toDF("x", "nx"), "x").join(n.toDF("y", "ny"), "y").where(F.col("c") >= min_sim * (F.col("nx") + F.col("ny") - F.col("c")))
    return graph_from_edges(_edges(p, F.col("x"), F.col("y")), docs.select("doc_id"))


def hashed_sets(docs: DataFrame, k: int = 5) -> DataFrame:
    """(doc_id, a) sorted 64-bit hashes of the distinct shingles of shingle_sets(); rows that share an id are one set."""
    words = F.filter(F.split(F.lower("text"), r"\s+"), lambda x: x != "")
    grams = lambda w: F.transform(F.sequence(F.lit(1), F.size(w) - (k - 1)), lambda i: F.xxhash64(F.array_join(F.slice(w, i, k), " ")))
    own = lambda w: F.when(F.size(w) >= k, F.sort_array(F.array_distinct(grams(w))))
    bound = F.transform(F.array(words), own)[0]  # as an argument of a function the words are made once, however plans are joined up
    sets = docs.where(F.col("doc_id").isNotNull() & (F.size(words) >= k)).select("doc_id", bound.alias("a"))
    again = stage(docs.groupBy("doc_id").agg(F.count("*").alias("n")).where("n > 1").select("doc_id"), "again")
    if not again.limit(1).count():
        return sets
    joined = sets.join(again, "doc_id", "left_semi").groupBy("doc_id").agg(F.sort_array(F.array_distinct(F.flatten(F.collect_list("a")))).alias("a"))
    return sets.join(again, "doc_id", "left_anti").unionByName(joined)


BROADCAST_IDS = 1_000_000  # ids that are sent to all tasks at most (8 bytes each); more are joined by a shuffle


def _ids_of(sets: DataFrame, ids: DataFrame, how: str) -> DataFrame:
    """sets joined with stored ids(doc_id), by a broadcast of these if they are few: the sets then need not move."""
    return sets.join(F.broadcast(ids) if ids.count() <= BROADCAST_IDS else ids, "doc_id", how)


def jaccard_edges(sets: DataFrame, min_sim: float) -> DataFrame:
    """(x, y) that give the components of all pairs with a Jaccard of min_sim over sets(doc_id, a), stored.

    Documents of one set are tied to the smallest id among them, which alone is compared on.
    Two sets of that similarity share one of their rarest n - ceil(min_sim n) + 1 shingles, so
    only those are joined; shingles of one set come first and never meet, so they are only counted.
    The sets are made anew for each of three passes, of which one moves every shingle, once: stored
    and moved together they take several times the documents' space. Large groups of sets that are
    near but not equal stay quadratic.
    """
    named = stage(sets.select("doc_id", F.struct(F.size("a"), F.xxhash64("a"), F.xxhash64(F.lit(1), "a")).alias("key")), "sets")
    least = named.groupBy("key").agg(F.min("doc_id").alias("y"))
    copies = stage(named.join(least, "key").where("doc_id <> y").select("doc_id", "y"), "copies")
    each = _ids_of(sets, copies.select("doc_id"), "left_anti").select(F.col("doc_id").alias("x"), F.size("a").alias("n"), F.explode_outer("a").alias("s"))
    shared = each.withColumn("df", F.count("*").over(Window.partitionBy("s"))).where("df > 1")
    own = Window.partitionBy("x")
    ranked = shared.withColumn("k", F.col("n") - F.count("*").over(own) + F.row_number().over(own.orderBy("df", "s")))
    rare = stage(ranked.where(F.col("k") <= F.col("n") - F.ceil(F.col("n") * min_sim - 1e-9) + 1).select("x", "n", "s"), "rare")
    fit = (F.col("b.n") >= F.col("a.n") * min_sim - 1e-9) & (F.col("a.n") >= F.col("b.n") * min_sim - 1e-9)
    cand = stage(rare.alias("a").join(rare.alias("b"), "s").where((F.col("a.x") < F.col("b.x")) & fit).select(F.col("a.x").alias("x"), F.col("b.x").alias("y")).distinct(), "pairs")
    drop(rare)
    ends = stage(cand.select(F.explode(F.array("x", "y")).alias("doc_id")).distinct(), "ends")
    held = stage(_ids_of(sets, ends, "left_semi"), "sets")
    both = cand.join(held.toDF("x", "p"), "x").join(held.toDF("y", "q"), "y").withColumn("c", F.size(F.array_intersect("p", "q")))
    near = both.where(F.col("c") >= min_sim * (F.size("p") + F.size("q") - F.col("c"))).select("x", "y")
    edges = stage(copies.select(F.col("doc_id").alias("x"), "y").unionByName(near), "edges")
    for used in (named, copies, cand, ends, held):
        drop(used)
    return edges


def doc_term(spark: SparkSession, d: str, max_docs: int | None = 5) -> Graph:
    """Documents and their words of three or more letters a-z found in 2 to max_docs documents (None: any number)."""
    docs = load_table(spark, d, "documents")
    words = docs.select("doc_id", F.explode(F.array_distinct(F.regexp_extract_all(F.lower("text"), F.lit("([a-z]{3,})")))).alias("w"))
    keep = words.groupBy("w").agg(F.count("*").alias("df")).where(f"df between 2 and {max_docs}" if max_docs else "df > 1")
    return graph_from_edges(_edges(words.join(keep, "w"), F.col("doc_id"), string_id(F.col("w"))), docs.select("doc_id"))


def page_href(spark: SparkSession, d: str) -> Graph:
    """Pages and the link targets in their HTML."""
    pages = load_table(spark, d, "pages")
    links = pages.select("page_id", F.explode(F.array_distinct(F.regexp_extract_all("html", F.lit('href="([^"]+)"')))).alias("h"))
    return graph_from_edges(_edges(links, F.col("page_id"), string_id(F.col("h"))), pages.select("page_id"))


def page_host(spark: SparkSession, d: str) -> Graph:
    """Pages and their hosts."""
    pages = load_table(spark, d, "pages")
    host = F.regexp_extract("url", "^https?://([^/?#]+)", 1)
    return graph_from_edges(_edges(pages, F.col("page_id"), string_id(host)), pages.select("page_id"))


PAIR_BLOCKS, PAIR_BLOCK = 16, 4096  # vectors are dealt to about so many blocks, more where a block would hold more than this


def _dot(x: str, y: str) -> Column:
    return F.aggregate(F.zip_with(x, y, lambda a, b: a * b), F.lit(0.0), lambda s, v: s + v)


def _vectors(vec: DataFrame) -> DataFrame:
    return vec.select("vec_id", F.transform("embedding", lambda x: x.cast("double")).alias("e"))


def _block_pairs(min_cos: float) -> Callable[[pa.Table], pa.Table]:
    """Arrow function over two blocks' rows (i, j, own, vec_id, embedding) of one length: (x, y, cos) of their pairs.

    A matrix product picks the pairs, with room for its rounding; each one's cosine is then summed in the order of the elements.
    """

    def pairs(t: pa.Table) -> pa.Table:
        i, j = t.column("i")[0].as_py(), t.column("j")[0].as_py()
        own, ids = t.column("own").to_numpy(), t.column("vec_id").to_numpy()
        e = t.column("embedding").combine_chunks().flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(len(ids), -1)
        left, right = np.flatnonzero(own == i), np.flatnonzero(own == j)
        found: list[tuple[np.ndarray, ...]] = []
        with np.errstate(all="ignore"):
            norms = np.sqrt((e * e).sum(axis=1))
            top = norms.max(initial=0.0)
            room = min_cos - 1e-12 * top * top
            for lo in range(0, len(left), 256):
                rows = left[lo : lo + 256]
                hit = ~(e[rows] @ e[right].T < room)  # not a number counts as large, as in SQL
                if i == j:
                    hit &= np.arange(lo, lo + len(rows))[:, None] < np.arange(len(right))
                a, b = np.nonzero(hit)
                for at in range(0, len(a), 20_000):
                    x, y = rows[a[at : at + 20_000]], right[b[at : at + 20_000]]
                    cos = np.cumsum(e[x] * e[y], axis=1)[:, -1] if e.shape[1] else np.zeros(len(x))
                    keep = ~(cos < min_cos) & (ids[x] != ids[y])
                    found.append((np.minimum(ids[x], ids[y])[keep], np.maximum(ids[x], ids[y])[keep], cos[keep]))
        x, y, cos = (np.concatenate(c) for c in zip(*found, strict=True)) if found else (np.empty(0, np.int64), np.empty(0, np.int64), np.empty(0))
        return pa.table({"x": x, "y": y, "cos": cos})

    return pairs


def cosine_pairs(vec: DataFrame, min_cos: float, max_rows: int | None = None) -> DataFrame:
    """(x, y, cos) of all pairs of unit vectors at or above min_cos, exactly.

    Compares every pair, two blocks of vectors a task. Tables above max_rows, if given, are refused;
    hyperplane_pairs is the way for those. Vectors with a null, and two of unlike lengths, have no cosine.
    """
    n = vec.count()
    if max_rows is not None and n > max_rows:
        raise ValueError(f"{n} vectors are more than max_rows = {max_rows}; use hyperplane_pairs")
    blocks = min(max(1, -(-n // 64)), max(PAIR_BLOCKS, -(-n // PAIR_BLOCK)))
    whole = F.col("vec_id").isNotNull() & F.col("embedding").isNotNull() & ~F.exists("embedding", lambda x: x.isNull())
    own = vec.where(whole).select(F.col("vec_id").cast("long").alias("vec_id"), "embedding", F.size("embedding").alias("len"), F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).cast("int").alias("own"))
    other = F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))
    dealt = own.withColumn("o", other).select(F.least("own", "o").alias("i"), F.greatest("own", "o").alias("j"), "len", "own", "vec_id", "embedding")
    dealt = dealt.repartition(min(4096, blocks * (blocks + 1) // 2), "i", "j", "len")
    return dealt.groupBy("i", "j", "len").applyInArrow(_block_pairs(min_cos), "x long, y long, cos double")


def tables_for(min_cos: float, bits: int, recall: float) -> int:
    """How many tables of so many hyperplanes a pair at min_cos needs to meet in one with probability recall."""
    meet = (1 - math.acos(min_cos) / math.pi) ** bits
    return max(1, math.ceil(math.log(1 - recall) / math.log(1 - meet)))


def hyperplane_pairs(vec: DataFrame, min_cos: float, recall: float = 0.95, bits: int = 8, tables: int | None = None, seed: int = 11) -> DataFrame:
    """(x, y, cos): pairs that fall on the same side of all hyperplanes of some table, then the exact filter.

    Each pair at or above min_cos is found with probability recall at least, at any table size
    (tables None: as many as that takes). Raise bits with the logarithm of the table, as the
    share of unrelated pairs that meet is tables / 2^bits.
    """
    tables = tables or tables_for(min_cos, bits, recall)

    @F.arrow_udf("array<long>")
    def keys(e: pa.Array) -> pa.Array:
        x = e.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(len(e), -1)
        planes = np.random.default_rng(seed).standard_normal((x.shape[1], tables * bits)) if len(e) else np.empty((0, tables * bits))
        side = (x @ planes > 0).reshape(len(e), tables, bits)
        out = side @ (1 << np.arange(bits, dtype=np.int64)) + (np.arange(tables, dtype=np.int64) << bits)
        return pa.ListArray.from_arrays(pa.array(np.arange(len(e) + 1, dtype=np.int32) * tables), pa.array(out.ravel()))

    sig = vec.select("vec_id", F.explode(keys("embedding")).alias("k"))
    cand = sig.alias("a").join(sig.alias("b"), "k").where("a.vec_id < b.vec_id").select(F.col("a.vec_id").alias("x"), F.col("b.vec_id").alias("y")).distinct()
    v = _vectors(vec)
    return cand.join(v.toDF("x", "ex"), "x").join(v.toDF("y", "ey"), "y").select("x", "y", _dot("ex", "ey").alias("cos")).where(F.col("cos") >= min_cos)


def emb_cos(spark: SparkSession, d: str, min_cos: float = 0.4) -> Graph:
    """Vectors with a cosine of at least min_cos."""
    vec = load_table(spark, d, "embeddings")
    return graph_from_edges(_edges(cosine_pairs(vec, min_cos), F.col("x"), F.col("y")), vec.select("vec_id"))


def user_k(spark: SparkSession, d: str) -> Graph:
    """Users and the key k in their events' JSON."""
    ev = load_table(spark, d, "events").select("user_id", F.from_json("props", "k int")["k"].cast("long").alias("k"))
    return graph_from_edges(_edges(ev, 2 * F.col("user_id"), 2 * F.col("k") + 1))


GRAPHS = {
    "order_customer": order_customer, "geo": geo, "part_supplier": part_supplier, "order_part": order_part,
    "order_part_q41": lambda s, d: order_part(s, d, 41), "order_part_q50": lambda s, d: order_part(s, d, 50),
    "copurchase": copurchase, "customer_block": customer_block, "event_user_chain": event_user_chain,
    "event_session_6h": event_session, "event_path": event_path, "conversation": conversation,
    "doc_exact": doc_exact, "doc_lines": doc_lines, "doc_jaccard": doc_jaccard, "doc_term": doc_term,
    "page_href": page_href, "page_host": page_host, "emb_cos04": emb_cos, "emb_cos03": lambda s, d: emb_cos(s, d, 0.3),
    "user_k": user_k,
}
