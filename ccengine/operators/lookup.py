"""Reading values through pointers when most pointers meet at a few places."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ccengine.scratch import stage_for_one_plan


def owner(id_col: Column, n: int, p: int, kind: str = "block") -> Column:
    """Which of p owners keeps an id of 0..n-1: block, cyclic or hash."""
    if kind == "block":
        return F.least(F.floor(id_col * F.lit(p) / F.lit(max(n, 1))), F.lit(p - 1)).cast("int")
    if kind == "cyclic":
        return F.pmod(id_col, F.lit(p)).cast("int")
    if kind == "hash":
        return F.pmod(F.xxhash64(id_col), F.lit(p)).cast("int")
    raise ValueError(kind)


def requests_per_owner(keys: DataFrame, key: str, n: int, p: int, kind: str = "block") -> DataFrame:
    """(owner, requests): how many rows of keys ask each owner for a value."""
    return keys.groupBy(owner(F.col(key), n, p, kind).alias("owner")).agg(F.count("*").alias("requests"))


def hot_keys(keys: DataFrame, key: str, hot_factor: float, parts: int, max_hot: int) -> DataFrame:
    """(key, asked) of at most max_hot keys asked more than hot_factor times a partition's fair share."""
    asked = keys.groupBy(key).agg(F.count("*").alias("asked"))
    fair = keys.agg((F.count("*") * F.lit(hot_factor) / F.lit(parts)).alias("fair"))
    return asked.join(F.broadcast(fair), F.col("asked") > F.col("fair")).orderBy(F.desc("asked"), key).limit(max_hot).select(key)


def gather(keys: DataFrame, key: str, values: DataFrame, out: str, hot_factor: float = 0.0, dedupe: bool = False, max_hot: int = 10_000) -> DataFrame:
    """keys with column ``out`` = value of values(id, val) at ``key``; keys without a value are dropped.

    Plain: one equi-join, its skew left to adaptive execution. dedupe: each distinct key is
    asked for once and the answers are joined back. hot_factor > 0: keys asked for more than
    hot_factor times the fair share of a partition (at most max_hot of them) are answered by a
    broadcast, the rest by a shuffle; the keys and the hot ones are stored first, since they are
    read several times and may be a whole round's plan. All three give the same rows.
    """
    v = values.select(F.col("id").alias("_id"), F.col("val").alias(out))
    if dedupe:
        asked = keys.select(F.col(key).alias("_k")).distinct()
        v = asked.join(v, F.col("_k") == F.col("_id")).select("_id", out)
    if hot_factor <= 0:
        return keys.join(v, F.col(key) == F.col("_id")).drop("_id")
    parts = int(keys.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    keys = stage_for_one_plan(keys, "keys")
    hot = stage_for_one_plan(hot_keys(keys.select(F.col(key).alias("_h")), "_h", hot_factor, parts, max_hot), "hot")
    hot_values = F.broadcast(v.join(F.broadcast(hot), F.col("_id") == F.col("_h"), "left_semi"))
    cold = keys.join(F.broadcast(hot), F.col(key) == F.col("_h"), "left_anti")
    near = keys.join(hot_values, F.col(key) == F.col("_id")).drop("_id")
    return near.unionByName(cold.join(v, F.col(key) == F.col("_id")).drop("_id"))
