"""Components from SQL."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ccengine.config import CCConfig
from ccengine.functions import cost
from ccengine.operators.graph import graph_from_edges
from ccengine.plans.facade import connected_components


def components_view(spark: SparkSession, edges_view: str, labels_view: str = "cc_labels", method: str = "auto", cfg: CCConfig = CCConfig()) -> DataFrame:
    """Solve the graph of a view with columns src and dst and register the labels as a view."""
    labels = connected_components(graph_from_edges(spark.table(edges_view)), method, cfg).labels
    labels.createOrReplaceTempView(labels_view)
    return labels


@F.udtf(returnType="id bigint, component bigint")
class SmallComponents:
    """Table function over a table argument of edges: union-find in one task, for small inputs.

    SELECT * FROM small_components(TABLE(edges) WITH SINGLE PARTITION)
    """

    def __init__(self) -> None:
        self.up: dict[int, int] = {}

    def _find(self, x: int) -> int:
        while self.up.setdefault(x, x) != x:
            self.up[x] = self.up[self.up[x]]
            x = self.up[x]
        return x

    def eval(self, row) -> None:
        ends = [x for x in (row[0], row[1]) if x is not None]
        roots = [self._find(x) for x in ends]
        if len(roots) == 2 and roots[0] != roots[1]:
            self.up[max(roots)] = min(roots)

    def terminate(self) -> Iterator[tuple[int, int]]:
        for x in list(self.up):
            yield x, self._find(x)


@F.udtf(returnType="src bigint, dst bigint")
class CliqueEdges:
    """All edges of the clique of an array of ids."""

    def eval(self, ids) -> Iterator[tuple[int, int]]:
        ids = sorted({x for x in ids or [] if x is not None})
        for i, a in enumerate(ids):
            for b in ids[i + 1 :]:
                yield a, b


def register_sql(spark: SparkSession) -> None:
    """Register small_components, clique_edges and the cost formulas as SQL functions."""
    spark.udtf.register("small_components", SmallComponents)
    spark.udtf.register("clique_edges", CliqueEdges)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION cost_spmv(m DOUBLE, n DOUBLE, p DOUBLE, a DOUBLE, b DOUBLE) RETURNS DOUBLE RETURN m / p + b * (n / sqrt(p) * ((sqrt(p) - 1) / sqrt(p) + log2(sqrt(p)))) + a * (sqrt(p) + log2(sqrt(p)))")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION cost_assign(nnz DOUBLE, p DOUBLE, a DOUBLE, b DOUBLE) RETURNS DOUBLE RETURN nnz / p + b * nnz / p + a * (p - 1)")


__all__ = ["CliqueEdges", "SmallComponents", "components_view", "cost", "register_sql"]
