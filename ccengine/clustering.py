"""Markov clustering with component labelling as its last step."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ccengine.config import CCConfig, NotConverged
from ccengine.operators.graph import graph_from_edges
from ccengine.plans.grand_hook import grand_hook
from ccengine.plans.loop import settle
from ccengine.scratch import drop, stage

BLOCKS, BLOCK_ENTRIES = 16, 4_000_000  # a product's columns are dealt over so many blocks at least; a block takes about so many entries of the left matrix at most
#: What is done to a finished column: (rows, values) to (rows, values).
Columnwise = Callable[[np.ndarray, np.ndarray], tuple[np.ndarray, np.ndarray]]


def normalise(m: DataFrame) -> DataFrame:
    """Divide each column by its sum."""
    total = m.groupBy("col").agg(F.sum("val").alias("t"))
    return m.join(total, "col").select("row", "col", (F.col("val") / F.col("t")).alias("val"))


def with_loops(vertices: DataFrame, weighted: DataFrame) -> DataFrame:
    """Symmetric matrix (row, col, val) of edges (src, dst, weight) with a loop of the column's largest weight (1 if isolated)."""
    both = weighted.where("src <> dst").select(F.inline(F.array(F.struct(F.col("src").alias("row"), F.col("dst").alias("col"), F.col("weight").cast("double").alias("val")), F.struct(F.col("dst").alias("row"), F.col("src").alias("col"), F.col("weight").cast("double").alias("val"))))).groupBy("row", "col").agg(F.max("val").alias("val"))
    loop = vertices.join(both.groupBy(F.col("col").alias("id")).agg(F.max("val").alias("v")), "id", "left").select(F.col("id").alias("row"), F.col("id").alias("col"), F.coalesce("v", F.lit(1.0)).alias("val"))
    return both.unionByName(loop)


def _column(rows: np.ndarray, vals: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Sums of vals by row number below n, for the rows there are; by sorting where the column is short."""
    if 8 * len(rows) < n:
        at, slot = np.unique(rows, return_inverse=True)
        return at, np.bincount(slot, weights=vals, minlength=len(at))
    at = np.flatnonzero(np.bincount(rows, minlength=n))
    return at, np.bincount(rows, weights=vals, minlength=n)[at]


def _block_product(then: tuple[Columnwise, ...]) -> Callable[[pa.Table, pa.Table], pa.Table]:
    """Arrow function over the entries (row, col, val) of some columns of b and those of a that they meet: these columns of a b."""

    def entries(t: pa.Table) -> list[np.ndarray]:
        r, c, v = (t.column(x).to_numpy() for x in ("row", "col", "val"))
        order = np.lexsort((r, c))
        return [r[order], c[order], v[order]]

    def multiply(left: pa.Table, right: pa.Table) -> pa.Table:
        (ar, ac, av), (br, bc, bv) = entries(left), entries(right)
        names, ar = np.unique(ar, return_inverse=True)
        lo, hi = np.searchsorted(ac, br, "left"), np.searchsorted(ac, br, "right")
        starts = np.flatnonzero(np.r_[True, bc[1:] != bc[:-1]]) if len(bc) else np.empty(0, np.int64)
        out: list[tuple[np.ndarray, ...]] = []
        for s, e in zip(starts, np.r_[starts[1:], len(bc)], strict=True):
            size = hi[s:e] - lo[s:e]
            if not size.sum():
                continue
            end = np.cumsum(size)
            at = np.arange(end[-1]) + np.repeat(lo[s:e] - end + size, size)
            rows, vals = _column(ar[at], av[at] * np.repeat(bv[s:e], size), len(names))
            with np.errstate(all="ignore"):
                rows, vals = reduce(lambda x, f: f(*x), then, (rows, vals))
            out.append((names[rows], np.full(len(rows), bc[s]), vals))
        r, c, v = (np.concatenate(x) for x in zip(*out, strict=True)) if out else (np.empty(0, np.int64), np.empty(0, np.int64), np.empty(0))
        return pa.table({"row": pa.array(r, pa.int64()), "col": pa.array(c, pa.int64()), "val": pa.array(v, pa.float64())})

    return multiply


def product(a: DataFrame, b: DataFrame, *then: Columnwise) -> DataFrame:
    """Sparse product of stored matrices (row, col, val), with then done to each of its columns in turn.

    Columns of b are dealt over blocks, and each block gets the columns of a that it needs: all its products
    are added up in one task and never travel. Where a is large there are more blocks, each of fewer columns.
    """
    own = b.groupBy(F.col("row").alias("k")).agg(F.count("*").alias("n")).join(a.groupBy(F.col("col").alias("k")).agg(F.count("*").alias("m")), "k")
    seen = own.agg(F.sum(F.col("n") * F.col("m")).alias("products"), F.sum("m").alias("entries")).first()
    blocks = BLOCKS if (seen.entries or 0) <= BLOCK_ENTRIES else max(BLOCKS, -(-int(seen.products) // BLOCK_ENTRIES))
    cast = [F.col("row").cast("long").alias("row"), F.col("col").cast("long").alias("col"), F.col("val").cast("double").alias("val")]
    right = b.select(*cast, F.pmod(F.xxhash64("col"), F.lit(blocks)).alias("block"))
    needs = right.select(F.col("block").alias("_b"), F.col("row").alias("_k")).distinct()
    left = a.select(*cast).join(needs, F.col("col") == F.col("_k")).select("row", "col", "val", F.col("_b").alias("block"))
    return left.groupBy("block").cogroup(right.groupBy("block")).applyInArrow(_block_product(then), "row long, col long, val double")


def expand(m: DataFrame, power: int = 2, *then: Columnwise) -> DataFrame:
    """Matrix power of a stored matrix by repeated sparse products; then is done to each column of the last."""
    out = m
    for left in range(power - 2, -1, -1):
        made = product(out, m, *(() if left else then))
        out = stage(made, "mcl") if left else made
    return reduce(lambda x, f: by_column(x, f), then, out) if power < 2 else out


def by_column(m: DataFrame, f: Columnwise) -> DataFrame:
    """m with f done to each column."""

    def run(t: pa.Table) -> pa.Table:
        r, v = f(t.column("row").to_numpy(), t.column("val").to_numpy())
        return pa.table({"row": pa.array(r, pa.int64()), "col": pa.array(np.full(len(r), t.column("col")[0].as_py()), pa.int64()), "val": pa.array(v, pa.float64())})

    return m.select(F.col("row").cast("long").alias("row"), F.col("col").cast("long").alias("col"), F.col("val").cast("double").alias("val")).groupBy("col").applyInArrow(run, "row long, col long, val double")


def inflated(r: float = 2.0) -> Columnwise:
    """inflate() of a column."""

    def f(rows: np.ndarray, vals: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        up = vals * vals if r == 2 else vals**r
        return rows, up / up.sum()

    return f


def pruned(threshold: float = 1e-4) -> Columnwise:
    """prune() of a column; what is not a number counts as large, as in SQL."""

    def f(rows: np.ndarray, vals: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        keep = ~(vals < threshold) | (vals == vals.max())
        return rows[keep], vals[keep] / vals[keep].sum()

    return f


def inflate(m: DataFrame, r: float = 2.0) -> DataFrame:
    """Entries to the power r, columns normalised again."""
    return normalise(m.select("row", "col", F.pow("val", F.lit(r)).alias("val")))


def prune(m: DataFrame, threshold: float = 1e-4) -> DataFrame:
    """Drop entries below the threshold, keeping each column's largest, and normalise."""
    top = m.groupBy("col").agg(F.max("val").alias("mx"))
    kept = m.join(top, "col").where((F.col("val") >= threshold) | (F.col("val") == F.col("mx")))
    return normalise(kept.select("row", "col", "val"))


def markov_cluster(vertices: DataFrame, weighted: DataFrame, expansion: int = 2, inflation: float = 2.0, threshold: float = 1e-4, max_rounds: int = 60, tol: float = 1e-6, cc=grand_hook, cfg: CCConfig = CCConfig()) -> tuple[DataFrame, list[dict]]:
    """(id, component) clusters, and a trace row a round (stored entries, largest change).

    weighted(src, dst, weight). Expand, inflate and prune until no entry moves by more than
    tol; clusters are the components of the symmetrised limit matrix.
    """
    m = stage(normalise(with_loops(vertices.select("id"), weighted)), "mcl")
    trace: list[dict] = []
    for _ in range(max_rounds):
        nxt = stage(expand(m, expansion, inflated(inflation), pruned(threshold)), "mcl")
        diff = nxt.alias("a").join(m.alias("b"), ["row", "col"], "full_outer").select(F.abs(F.coalesce("a.val", F.lit(0.0)) - F.coalesce("b.val", F.lit(0.0))).alias("x"))
        seen = diff.agg(F.max("x").alias("x"), F.count("*").alias("n")).first()
        trace.append({"round": len(trace) + 1, "entries": seen.n, "change": seen.x or 0.0})
        drop(m)
        m = nxt
        if (seen.x or 0.0) <= tol:
            edges = m.select(F.col("row").alias("src"), F.col("col").alias("dst"))
            return cc(graph_from_edges(edges, vertices.select("id")), cfg).labels, trace
    raise NotConverged("markov_cluster", trace)


__all__ = ["expand", "inflate", "inflated", "markov_cluster", "normalise", "product", "prune", "pruned", "settle", "with_loops"]
