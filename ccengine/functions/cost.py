"""The α-β model: T = F + βW + αS, for single operators and for whole runs.

All take columns, column names or numbers and give columns, so a cost can be computed over a
trace table. n vertices, m stored (directed) edges, p processes on a square grid, alpha the
latency and beta the inverse bandwidth in units of one operation; f and g are the densities
of the input vector and of the output before it is reduced.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def _c(x: Column | float | str) -> Column:
    return F.col(x) if isinstance(x, str) else x if isinstance(x, Column) else F.lit(float(x))


def cost_total(flops, words, messages, alpha, beta) -> Column:
    """Operations, words moved and messages put together."""
    return _c(flops) + _c(beta) * _c(words) + _c(alpha) * _c(messages)


def _grid(work: Column, moved: Column, p: Column, alpha, beta) -> Column:
    """A product on a grid of side s: the vector part is gathered along one side and reduced along the other."""
    s = F.sqrt(p)
    return cost_total(work, moved / s * ((s - 1) / s + F.log2(s)), s + F.log2(s), alpha, beta)


def cost_spmv(m, n, p, alpha, beta) -> Column:
    """Product with a dense vector."""
    return _grid(_c(m) / _c(p), _c(n), _c(p), alpha, beta)


def cost_spmspv(m, n, p, f, g, alpha, beta) -> Column:
    """Product with a sparse vector; an output part above density 1 is reduced densely."""
    f, g = _c(f), F.least(_c(g), F.lit(1.0))
    return _grid(_c(m) * f / _c(p), _c(n) * f + _c(n) * g, _c(p), alpha, beta)


def cost_assign(nnz, p, alpha, beta) -> Column:
    """Irregular all-to-all of nnz stored values (of the source for assign, of the result for extract)."""
    share = _c(nnz) / _c(p)
    return cost_total(share, share, _c(p) - 1, alpha, beta)


cost_extract = cost_assign


def _run(m, n, p, alpha, beta, rounds: Column) -> Column:
    n, p = _c(n), _c(p)
    s = F.sqrt(p)
    return cost_total(_c(m) * rounds / p, n * rounds * F.log2(s) / s, (p - 1) * rounds, alpha, beta)


def cost_star_total(m, n, p, alpha, beta) -> Column:
    """A whole run of the star method, lg n rounds on dense vectors."""
    return _run(m, n, p, alpha, beta, F.log2(_c(n)))


def cost_grand_total(m, n, p, alpha, beta) -> Column:
    """A whole run of the grandparent method in its worst case of n rounds."""
    return _run(m, n, p, alpha, beta, _c(n))
