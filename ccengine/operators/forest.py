"""Parent-pointer forests: a table (id, f) whose roots point at themselves."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ccengine.operators.lookup import gather


def parents(state: DataFrame) -> DataFrame:
    """The parent vector as (id, val)."""
    return state.select("id", F.col("f").alias("val"))


def grandparents(state: DataFrame, **skew) -> DataFrame:
    """state plus gf = f(f)."""
    return gather(state.drop("gf"), "f", parents(state), "gf", **skew)


def shortcut_step(state: DataFrame, **skew) -> DataFrame:
    """Every vertex hops to its grandparent."""
    return grandparents(state, **skew).withColumn("f", F.col("gf")).drop("gf")


def star_check(state: DataFrame, **skew) -> DataFrame:
    """state plus gf and star: whether a vertex's whole tree has no vertex below the root's children.

    A vertex whose grandparent is not its parent is deep, and that grandparent, if it is a root,
    has no star. So a vertex is in a star if its parent is its grandparent (hence a root) and
    no deep vertex names that root. Both lookups go by parent: the rows move once.
    """
    withgf = grandparents(state.drop("star"), **skew)
    deep = withgf.where("f <> gf").select(F.col("gf").alias("_root")).distinct()
    flagged = withgf.join(deep, F.col("f") == F.col("_root"), "left")
    return flagged.withColumn("star", (F.col("f") == F.col("gf")) & F.col("_root").isNull()).drop("_root")


def canonical_labels(state: DataFrame) -> DataFrame:
    """(id, component) with the smallest member as the label, for a forest flattened to stars."""
    least = state.groupBy("f").agg(F.min("id").alias("component"))
    return state.join(least, "f").select("id", "component")


def check_forest(state: DataFrame, max_depth: int = 64) -> bool:
    """Whether every pointer chain ends in a root (no cycle): doubling lookups reach a fixpoint of roots."""
    from ccengine.scratch import stage

    cur = state.select("id", "f")
    for _ in range(max_depth):
        nxt = stage(shortcut_step(cur), "check")
        moved = nxt.join(cur.toDF("id", "g"), "id").where("f <> g").limit(1).count()
        cur = nxt
        if not moved:
            break
    roots = state.where("id = f").select(F.col("id").alias("f"))
    return cur.join(roots, "f", "left_anti").limit(1).count() == 0


def tree_levels(state: DataFrame, max_depth: int = 64) -> DataFrame:
    """(id, level), 1 for roots; a diagnostic that walks one level a step."""
    from ccengine.scratch import stage

    cur = state.select("id", "f", F.col("f").alias("at"), F.when(F.col("id") == F.col("f"), 1).otherwise(2).alias("level"))
    for _ in range(max_depth):
        nxt = stage(gather(cur, "at", parents(state), "up").select("id", "f", F.col("up").alias("at"), F.when(F.col("up") != F.col("at"), F.col("level") + 1).otherwise(F.col("level")).alias("level"), (F.col("up") != F.col("at")).alias("go")), "level")
        cur = nxt.drop("go")
        if not nxt.where("go").limit(1).count():
            break
    return cur.select("id", "level")


def partition_diff(a: DataFrame, b: DataFrame) -> DataFrame:
    """Vertices on which two canonical labellings differ or that only one of them has."""
    return a.toDF("id", "ca").join(b.toDF("id", "cb"), "id", "full_outer").where("not (ca <=> cb)")
