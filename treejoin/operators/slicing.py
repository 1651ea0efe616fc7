"""Cutting giant documents into slices by start position, with the open ancestors carried into each slice.

A descendant goes to the slice of its start; an ancestor goes to the slice of its start and to all later ones that begin
inside it. At any cut at most as many ancestors are open as nest there, so A grows by at most height x (slices - 1) rows, and
each pair is found once, in its descendant's slice.

A given number of slices is a short array of cuts with each document. A document cut at every so many rows may have any number
of slices, so its rows find theirs by an equi-join on the stretch of positions that they are in.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..storage import stored

ROWS = 200_000


@dataclass(frozen=True)
class Cuts:
    """table: (doc, cuts) with the positions of the cuts, or, with a width, (doc, at, slice) of the stretches behind the first cut.

    A stretch is the positions from at * width on; those that hold no start of a node and no end of an ancestor have no row.
    """

    table: DataFrame
    width: int | None = None


def cuts(anc: DataFrame, desc: DataFrame, slices: int | None = None, rows: int = ROWS) -> Cuts | None:
    """What parts the rows of both lists of a document evenly, for documents that are cut at all.

    slices: so many for every document; None: one slice for every `rows` rows. Rows are counted by stretches of positions
    and only the stretches are summed up in a document's window; a stretch holds rows / 8 starts of a list at most.
    """
    if slices == 1:
        return None
    width = 1 if slices else max(rows // 8, 1)
    starts = anc.select("doc", "s", F.lit(1).alias("n")).union(desc.select("doc", "s", F.lit(1)))
    if not slices:
        starts = starts.union(anc.select("doc", "e", F.lit(0)))
    counted = starts.groupBy("doc", F.floor(F.col("s") / width).alias("at")).agg(F.sum("n").alias("n"))
    whole = Window.partitionBy("doc")
    before = F.coalesce(F.sum("n").over(whole.orderBy("at").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    if not slices:
        placed = counted.withColumn("number", F.floor(before / rows))
        placed = placed.withColumn("slice", F.dense_rank().over(whole.orderBy("number")) - 1).where("slice > 0")
        return Cuts(stored(placed.select("doc", "at", "slice")), width)
    summed = counted.withColumns({"before": before, "total": F.sum("n").over(whole)})
    placed = summed.withColumn("slice", F.floor(F.col("before") * slices / F.col("total"))).where("slice > 0")
    firsts = placed.groupBy("doc", "slice").agg(F.min("at").cast("long").alias("cut"))
    return Cuts(firsts.groupBy("doc").agg(F.array_sort(F.collect_list("cut")).alias("cuts")))


def largest(anc: DataFrame, desc: DataFrame) -> int:
    """Rows of the document that has most: one aggregate."""
    n = anc.select("doc").union(desc.select("doc")).groupBy("doc").agg(F.count(F.lit(1)).alias("n"))
    return n.agg(F.max("n")).first()[0] or 0


def _placed(df: DataFrame, cut: Cuts, **positions: str) -> DataFrame:
    """df with a column for each of `positions`: the slice that this position is in."""
    if cut.width is None:
        count = lambda p: F.size(F.filter(F.coalesce("cuts", F.array().cast("array<bigint>")), lambda x: x <= F.col(p)))
        return df.join(cut.table, "doc", "left").withColumns({name: count(p) for name, p in positions.items()}).drop("cuts")
    for name, p in positions.items():
        table = cut.table.select(F.col("doc").alias("_doc"), F.col("at").alias("_at"), F.col("slice").alias(name))
        df = df.join(table, (F.col("doc") == F.col("_doc")) & (F.floor(F.col(p) / cut.width) == F.col("_at")), "left").drop("_doc", "_at")
        df = df.withColumn(name, F.coalesce(name, F.lit(0)))
    return df


def assign(anc: DataFrame, desc: DataFrame, cut: Cuts | None) -> tuple[DataFrame, DataFrame]:
    """Both lists with a `slice` column, ancestors once for each slice that they reach into."""
    if cut is None:
        return anc.withColumn("slice", F.lit(0)), desc.withColumn("slice", F.lit(0))
    a = _placed(anc, cut, _from="s", _to="e").withColumn("slice", F.explode(F.sequence("_from", "_to"))).drop("_from", "_to")
    return a, _placed(desc, cut, slice="s")


def sliced(anc: DataFrame, desc: DataFrame, slice_rows: int | None) -> tuple[DataFrame, DataFrame]:
    """Both lists with a `slice` column: giant documents cut at every slice_rows rows, or nothing cut."""
    return assign(anc, desc, cuts(anc, desc, None, slice_rows) if slice_rows else None)
