"""Sharding by a hypergeometric communication matrix.

How many rows each input partition sends to each target cell is drawn first, from the exact
multivariate hypergeometric law, so shard sizes are exact before a row moves. Each partition
deals its cells out in a random order, rows are exchanged once, and every cell is permuted
again. A cell is a block of a shard small enough for one task, so no task holds a shard.

The matrix is never built: partitions are the leaves of a binary tree, a node's draw is
seeded by the node, and a task walks from the root to its own row.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ccengine.llm.text import added_names, numbered
from ccengine.scratch import stage

CELL_ROWS = 100_000


def hypergeometric(rng: np.random.Generator, good: int, bad: int, n: int) -> int:
    """Good ones among n drawn without replacement; ratio of uniforms beyond numpy's range of 1e9."""
    if n == 0 or good == 0:
        return 0
    if bad == 0:
        return n
    if good + bad < 1_000_000_000:
        return int(rng.hypergeometric(good, bad, n))
    lo, hi, pop = min(good, bad), max(good, bad), good + bad
    m = min(n, pop - n)
    a = m * lo / pop + 0.5
    sd = math.sqrt((pop - m) * m * (lo / pop) * (hi / pop) / (pop - 1) + 0.5)
    h = 2 * math.sqrt(2 / math.e) * sd + (3 - 2 * math.sqrt(3 / math.e))
    lg = math.lgamma
    weight = lambda k: lg(k + 1) + lg(lo - k + 1) + lg(m - k + 1) + lg(hi - m + k + 1)
    top = weight((m + 1) * (lo + 1) // (pop + 2))
    while True:
        u, v = 1 - rng.random(), rng.random()
        x = a + h * (v - 0.5) / u
        if not 0 <= x < min(m, lo) + 1:
            continue
        k = int(x)
        if 2 * math.log(u) <= top - weight(k):
            break
    k = m - k if good > bad else k
    return good - k if m < n else k


def split_cells(rng: np.random.Generator, cells: np.ndarray, n: int) -> np.ndarray:
    """How n rows drawn from all spread over cells of the given sizes."""
    out, rest = np.zeros_like(cells), int(cells.sum())
    for i, c in enumerate(cells.tolist()):
        if n == 0:
            break
        out[i] = hypergeometric(rng, c, rest - c, n)
        rest -= c
        n -= int(out[i])
    return out


def row_of(sizes: np.ndarray, cells: np.ndarray, part: int, seed: int) -> np.ndarray:
    """Row ``part`` of the communication matrix of partitions of the given sizes."""
    before = np.concatenate([[0], np.cumsum(sizes)])
    lo, hi, left = 0, len(sizes), cells.astype(np.int64)
    while hi - lo > 1:
        mid = (lo + hi) // 2
        first = split_cells(np.random.default_rng([seed, lo, hi]), left, int(before[mid] - before[lo]))
        left, lo, hi = (first, lo, mid) if part < mid else (left - first, mid, hi)
    return left


def shard(docs: DataFrame, shards: int = 16, seed: int = 1, cell_rows: int = CELL_ROWS) -> DataFrame:
    """docs with shard (0 to shards - 1, counts at most one apart) and slot (gapless from 0), uniformly shuffled.

    docs must be a scan or another plan whose partitions come out alike when run again;
    anything else should be staged first (``stage_first`` does it). A partition that has
    other rows than were counted raises an error instead of giving wrong sizes. All columns
    stay, whatever their names; added names get underscores if taken. Nulls and repeated rows are rows like others;
    an empty table gives an empty one.
    """
    names, docs = [*docs.columns, *added_names(docs, "shard", "slot")], numbered(docs)

    def size(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        n = sum(b.num_rows for b in batches)
        if n:
            yield pa.RecordBatch.from_pydict({"p": [TaskContext.get().partitionId()], "n": [n]})

    counted = {r.p: r.n for r in docs.mapInArrow(size, "p long, n long").collect()}  # a number a partition
    sizes = np.array([counted.get(p, 0) for p in range(max(counted, default=-1) + 1)], np.int64)
    total = int(sizes.sum())
    per = [total // shards + (s < total % shards) for s in range(shards)]
    blocks = max(1, -(-max(per, default=0) // cell_rows))
    cells = np.array([n // blocks + (b < n % blocks) for n in per for b in range(blocks)], np.int64)
    starts = np.concatenate([np.concatenate([[0], np.cumsum(cells[s * blocks : (s + 1) * blocks])[:-1]]) for s in range(shards)]).astype(np.int64)

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, at = TaskContext.get().partitionId(), 0
        labels = None
        for b in batches:
            if labels is None:
                if part >= len(sizes):
                    raise RuntimeError("the table's partitions changed between two passes; stage it first")
                labels = np.repeat(np.arange(len(cells), dtype=np.int32), row_of(sizes, cells, part, seed))
                np.random.default_rng([seed, part]).shuffle(labels)
            mine = labels[at : at + b.num_rows]
            at += b.num_rows
            if len(mine) < b.num_rows:
                raise RuntimeError("the table's partitions changed between two passes; stage it first")
            start = starts[mine]
            order = np.random.default_rng([seed, 1 + part, at]).integers(0, 1 << 62, len(mine))
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(mine // blocks), pa.array(start), pa.array(mine), pa.array(order)], names=[*b.schema.names, "shard", "start", "cell", "order"])
        if at != (sizes[part] if part < len(sizes) else 0):
            raise RuntimeError("the table's partitions changed between two passes; stage it first")

    kind = T.StructType([*docs.schema.fields, T.StructField("shard", T.IntegerType()), T.StructField("start", T.LongType()), T.StructField("cell", T.IntegerType()), T.StructField("order", T.LongType())])
    again = F.row_number().over(Window.partitionBy("cell").orderBy("order"))
    dealt = docs.mapInArrow(deal, kind).withColumn("slot", F.col("start") + again - 1)
    return dealt.select(*docs.columns, "shard", "slot").toDF(*names)


def stage_first(docs: DataFrame, **options) -> DataFrame:
    """shard() of a stored copy of docs, for plans whose partitions may change."""
    return shard(stage(docs, "unsharded"), **options)


def query(spark, d: str) -> DataFrame:
    """Shard and slot of every document under the law of equal row counts."""
    s = shard(spark.read.parquet(f"{d}/documents.parquet").select("doc_id", "text"))
    body = F.coalesce("text", F.lit(""))
    return s.select("doc_id", (F.octet_length(body) + 1).cast("long").alias("size"), F.crc32(body.cast("binary")).alias("text_crc32"), F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))
