"""Worst-case lists over the rows of a table: documents that are a chain of nested nodes, or a star under one node."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def _numbered(rows: DataFrame, key: str, n: int) -> DataFrame:
    """(doc, i, m): documents of n consecutive keys, each row's number in its document and the document's rows."""
    keyed = rows.select(F.floor(F.col(key) / n).cast("long").alias("doc"), F.col(key).alias("key"))
    whole = Window.partitionBy("doc")
    return keyed.select("doc", F.row_number().over(whole.orderBy("key")).cast("long").alias("i"), F.count(F.lit(1)).over(whole).alias("m"))


def _nodes(rows: DataFrame, *nodes) -> DataFrame:
    """(doc, s, e, level): for each row the given nodes, each as (s, e, level); a null start is no node."""
    parts = F.array(*[F.struct(s.cast("long").alias("s"), e.cast("long").alias("e"), level.cast("int").alias("level")) for s, e, level in nodes])
    return rows.select("doc", F.inline(parts)).where("s is not null")


def chain(rows: DataFrame, key: str, n: int) -> tuple[DataFrame, DataFrame]:
    """A: a document's rows, nested in each other; D: a text child of each before the next inner node and one after it."""
    i, m = F.col("i"), F.col("m")
    numbered = _numbered(rows, key, n)
    a = _nodes(numbered, (2 * i - 1, 4 * m + 2 - 2 * i, i))
    return a, _nodes(numbered, (2 * i, 2 * i, i + 1), (4 * m + 1 - 2 * i, 4 * m + 1 - 2 * i, i + 1))


def star(rows: DataFrame, key: str, n: int) -> tuple[DataFrame, DataFrame]:
    """A: a document's rows side by side, and one node over them; D: a text child of each row."""
    i, m = F.col("i"), F.col("m")
    numbered = _numbered(rows, key, n)
    a = _nodes(numbered, (3 * i - 1, 3 * i + 1, F.lit(2)), (F.when(i == 1, 1), 3 * m + 2, F.lit(1)))
    return a, _nodes(numbered, (3 * i, 3 * i, F.lit(3)))
