"""Text pieces several operators share, as Spark columns."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Blank characters that part words: space and U+0009 to U+000D.
BLANKS = " \t\n\x0b\x0c\r"


def words(text: Column) -> Column:
    """Array of maximal runs of non-blank characters; null and blank texts give an empty array."""
    bare = F.btrim(F.coalesce(text, F.lit("")), F.lit(BLANKS))
    return F.when(bare == "", F.array().cast("array<string>")).otherwise(F.split(bare, r"[ \x09-\x0D]+"))


def hex_number(c: Column, start: int = 1, digits: int = 13) -> Column:
    """Non-negative integer of some hex digits of a string."""
    return F.conv(F.substring(c, start, digits), 16, 10).cast("long")


def free_name(taken: list[str], want: str) -> str:
    """want, with underscores put before it until no column (whatever its case) is called so."""
    low = {x.lower() for x in taken}
    while want.lower() in low:
        want = "_" + want
    return want


def numbered(df: DataFrame) -> DataFrame:
    """df with its columns called _0, _1, ... by place, so that no name of theirs can meet one an operator uses inside."""
    return df.toDF(*[f"_{i}" for i in range(len(df.columns))])


def place(df: DataFrame, column: str) -> str:
    """What numbered(df) calls a column."""
    low = [c.lower() for c in df.columns]
    return f"_{df.columns.index(column) if column in df.columns else low.index(column.lower())}"


def added_names(df: DataFrame, *wanted: str) -> list[str]:
    """Names for added columns: each as wanted, with underscores before it where df or an earlier one has it."""
    taken = list(df.columns)
    for w in wanted:
        taken.append(free_name(taken, w))
    return taken[len(df.columns) :]
