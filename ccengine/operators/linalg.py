"""Sparse vectors and matrices as tables, with masked semiring operators.

A vector is a table (id, val) with unique ids; a missing id is a structural zero. A matrix
is a table (row, col[, val]). Every operator is a join, a grouped reduction, or a column
expression; a mask is a semi-join below the reduction and its complement an anti-join.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Semiring:
    """multiply(matrix value, vector value) and the aggregate that adds up a row."""

    name: str
    multiply: Callable[[Column, Column], Column]
    add: Callable[[Column], Column]


SECOND_MIN = Semiring("second_min", lambda a, x: x, F.min)
SECOND_MAX = Semiring("second_max", lambda a, x: x, F.max)
SECOND_ANY = Semiring("second_any", lambda a, x: x, F.any_value)
PLUS_TIMES = Semiring("plus_times", lambda a, x: a * x, F.sum)
OR_AND = Semiring("or_and", lambda a, x: a & x, F.bool_or)

MERGE: dict[str, Callable[[Column, Column], Column]] = {
    "min": F.least, "max": F.greatest,
    "second": lambda a, b: F.coalesce(b, a),
    "plus": lambda a, b: F.coalesce(a, F.lit(0)) + F.coalesce(b, F.lit(0)),
    "ne": lambda a, b: a != b,
}
REDUCE: dict[str, Callable[[Column], Column]] = {"min": F.min, "max": F.max, "plus": F.sum, "any": F.any_value}


def masked(v: DataFrame, mask: DataFrame | None, complement: bool = False) -> DataFrame:
    """Rows of v whose id is (or with complement is not) in mask(id)."""
    if mask is None:
        return v
    return v.join(mask.select("id"), "id", "left_anti" if complement else "left_semi")


def mxv(a: DataFrame, x: DataFrame, semiring: Semiring = SECOND_MIN, mask: DataFrame | None = None, complement: bool = False, accum: str | None = None, out: DataFrame | None = None, mask_mode: str = "pre") -> DataFrame:
    """Matrix times sparse vector: for each row, add over stored columns of multiply(a, x).

    Absent x contributes nothing. mask_mode "pre" drops masked matrix rows before the
    product is reduced, "post" after it; both give the same vector. With accum and out the
    result is merged into out.
    """
    value = F.col("a.val") if "val" in a.columns else F.lit(True)
    rows = a
    if mask is not None and mask_mode == "pre":
        rows = a.join(mask.select(F.col("id").alias("row")), "row", "left_anti" if complement else "left_semi")
    w = (rows.alias("a").join(x.alias("x"), F.col("a.col") == F.col("x.id"))
         .groupBy(F.col("a.row").alias("id")).agg(semiring.add(semiring.multiply(value, F.col("x.val"))).alias("val")))
    if mask is not None and mask_mode == "post":
        w = masked(w, mask, complement)
    return ewise_add(out, w, accum) if accum and out is not None else w


def extract(x: DataFrame, index: DataFrame, mask: DataFrame | None = None, complement: bool = False) -> DataFrame:
    """w(k) = x(index(k)); ids whose index points at a structural zero stay absent."""
    idx = masked(index, mask, complement)
    return idx.alias("i").join(x.alias("x"), F.col("i.val") == F.col("x.id")).select(F.col("i.id").alias("id"), F.col("x.val").alias("val"))


def assign(w: DataFrame, index: DataFrame, u: DataFrame, accum: str = "min", mask: DataFrame | None = None) -> DataFrame:
    """w(index(k)) takes u(k); writes to one cell are reduced, then merged with what w held."""
    writes = (index.alias("i").join(u.alias("u"), F.col("i.id") == F.col("u.id"))
              .groupBy(F.col("i.val").alias("id")).agg(REDUCE[accum](F.col("u.val")).alias("val")))
    return ewise_add(w, masked(writes, mask), accum)


def assign_scalar(w: DataFrame, value: object, index: DataFrame | None = None) -> DataFrame:
    """Set w to a constant, everywhere it is stored or at the ids of index(id) (added if absent)."""
    if index is None:
        return w.select("id", F.lit(value).alias("val"))
    kept = w.join(index.select("id"), "id", "left_anti")
    return kept.unionByName(index.select("id").distinct().select("id", F.lit(value).alias("val")))


def ewise_mult(x: DataFrame, y: DataFrame, op: str = "min") -> DataFrame:
    """op on the ids both vectors store."""
    return x.alias("x").join(y.alias("y"), "id").select("id", MERGE[op](F.col("x.val"), F.col("y.val")).alias("val"))


def ewise_add(x: DataFrame, y: DataFrame, op: str = "min") -> DataFrame:
    """op where both vectors store the id, else the one value there is."""
    a, b = F.col("x.val"), F.col("y.val")
    both = F.when(a.isNotNull() & b.isNotNull(), MERGE[op](a, b)).otherwise(F.coalesce(a, b))
    return x.alias("x").join(y.alias("y"), "id", "full_outer").select("id", both.alias("val"))


def nvals(x: DataFrame) -> DataFrame:
    """One row: how many entries are stored."""
    return x.agg(F.count("*").alias("nvals"))


def nrows(vertices: DataFrame) -> DataFrame:
    """One row: the dimension."""
    return vertices.agg(F.count("*").alias("nrows"))


def reduce(x: DataFrame, add: str = "plus") -> DataFrame:
    """One row: all values folded."""
    return x.agg(REDUCE[add](F.col("val")).alias("val"))


def dup(x: DataFrame) -> DataFrame:
    """A vector with the same entries (tables are values, so nothing is copied)."""
    return x.select("id", "val")


def extract_tuples(x: DataFrame) -> DataFrame:
    """The (id, val) listing; it stays distributed."""
    return x.select("id", "val")


def matrix(edges: DataFrame) -> DataFrame:
    """Boolean adjacency matrix of symmetric edges."""
    return edges.select(F.col("src").alias("row"), F.col("dst").alias("col"))


def choose_mxv(density_in: float, density_out: float, threshold: float = 0.1) -> str:
    """push (sparse product) if the input vector is sparse and the unreduced output has at most a value a row, else pull.

    density_in is the share of ids with a value; density_out the products over ids, that is
    density_in times the mean number of stored matrix entries a column.
    """
    return "push" if density_in < threshold and density_out <= 1 else "pull"
