"""Readers: the given tables and edge lists in the usual formats."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

EDGE_SCHEMA = "src bigint, dst bigint"


def load_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the Parquet tables of a scale-factor folder."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _without_size_lines(spark: SparkSession, path: str, lines: DataFrame, comment: str) -> DataFrame:
    """lines without each file's first line that is no comment.

    That line is read from the head of each file. An entry spelt like the size line stays, once.
    """
    own = lines.select("value", F.input_file_name().alias("file"))
    heads = []
    for name in {r.file for r in own.select("file").distinct().collect()}:  # a row a file
        head = spark.read.text(name).where(~F.col("value").startswith(comment) & (F.trim("value") != "")).first()
        heads.append((head.value, name))
    sizes = spark.createDataFrame(heads or [("", "")], "value string, file string")
    counted = own.join(F.broadcast(sizes.withColumn("size", F.lit(True))), ["value", "file"], "left")
    again = counted.where("size").groupBy("value", "file").count().where("count > 1").select("value")
    return counted.where("size is null").select("value").unionByName(again)


def read_edges(spark: SparkSession, path: str, format: str = "parquet", one_based: bool = False, comment: str = "%", sep: str | None = None) -> DataFrame:
    """Edge list (src, dst) from parquet, orc, json, csv, tsv, text or matrix-market coordinates.

    Text and matrix-market lines are split at blanks and comment lines are skipped. A
    matrix-market file's size line is the first one that is no comment; it is found on the
    driver, file by file, and lines equal to it are left out only as often as it stands there.
    Entries may carry a value (real, integer or complex fields), which is ignored. Lines that
    do not hold two integers give null ends, which graph building drops and counts.
    """
    if format in ("parquet", "orc"):
        df = spark.read.format(format).load(path).select(F.col("src").cast("long"), F.col("dst").cast("long"))
    elif format == "json":
        df = spark.read.schema(EDGE_SCHEMA).json(path)
    elif format in ("csv", "tsv"):
        df = spark.read.csv(path, schema=EDGE_SCHEMA, sep=sep or ("\t" if format == "tsv" else ","), comment=comment[:1])
    elif format in ("text", "mtx"):
        lines = spark.read.text(path).where(~F.col("value").startswith(comment) & (F.trim("value") != ""))
        part = F.split(F.trim("value"), r"\s+")
        if format == "mtx":
            lines, one_based = _without_size_lines(spark, path, lines, comment), True
        df = lines.select(F.try_element_at(part, F.lit(1)).try_cast("long").alias("src"), F.try_element_at(part, F.lit(2)).try_cast("long").alias("dst"))
    else:
        raise ValueError(f"unknown edge format {format}")
    return df.select((F.col("src") - 1).alias("src"), (F.col("dst") - 1).alias("dst")) if one_based else df
