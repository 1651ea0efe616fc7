"""Statistics of lists and the choice of an algorithm."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Row, Window
from pyspark.sql import functions as F

from ..operators.slicing import ROWS


def list_stats(nodes: DataFrame) -> DataFrame:
    """One row: rows, docs, rows of the largest document, distinct levels, and whether nodes of the list nest."""
    inner = F.max("e").over(Window.partitionBy("doc").orderBy("s").rowsBetween(Window.unboundedPreceding, -1)) > F.col("e")
    n = nodes.select("doc", "level", F.coalesce(inner, F.lit(False)).alias("nested"))
    per_doc = n.groupBy("doc").agg(F.count(F.lit(1)).alias("n"), F.max("nested").alias("nested"), F.collect_set("level").alias("levels"))
    return per_doc.agg(
        F.coalesce(F.sum("n"), F.lit(0)).alias("rows"), F.count(F.lit(1)).alias("docs"), F.coalesce(F.max("n"), F.lit(0)).alias("largest"),
        F.coalesce(F.max(F.size("levels")), F.lit(0)).cast("long").alias("levels"), F.coalesce(F.max("nested"), F.lit(False)).alias("nested"),
    )


@dataclass
class Choice:
    algorithm: str
    reasons: list[str] = field(default_factory=list)
    slice_rows: int | None = None


def choose_algorithm(anc: DataFrame, desc: DataFrame, axis: str = "descendant", order: str = "none", max_levels: int = 8, stats: Row | None = None, slice_rows: int = ROWS) -> Choice:
    """Children: one window. Descendants: windows while ancestors have few levels, else the stack in the wanted order.

    stats: a row of list_stats of the ancestors, where it is known, so that no job runs here.
    """
    if axis == "child":
        return Choice("level_window", ["a child's only possible parent is the last node one level up"])
    stats = stats or list_stats(anc.select("doc", "s", "e", "level")).first()
    reasons = [f"ancestors of a document have at most {stats['levels']} levels"]
    cut = None
    if stats["largest"] > slice_rows:
        cut = slice_rows
        reasons.append(f"a document has {stats['largest']} ancestors, so documents are cut at every {slice_rows} rows")
    if stats["levels"] <= max_levels:
        return Choice("level_window", reasons, cut)
    reasons.append("windows would multiply descendants by the levels")
    return Choice("stack_anc" if order == "ancestor" else "stack_desc", reasons, cut)


def explain_structural(anc: DataFrame, desc: DataFrame, axis: str = "descendant", order: str = "none") -> str:
    """The algorithm that auto takes and why, in lines."""
    choice = choose_algorithm(anc, desc, axis, order)
    return "\n".join([f"algorithm: {choice.algorithm}", f"slice rows: {choice.slice_rows or 'none'}", *[f"because {r}" for r in choice.reasons]])


def estimate_pairs(anc: DataFrame, desc: DataFrame, one_in: int = 1) -> int:
    """Ancestor-descendant pairs by counts alone, on one in so many documents."""
    from ..operators.window_joins import count_descendants

    part = lambda df: df if one_in == 1 else df.where(F.pmod(F.xxhash64("doc"), F.lit(one_in)) == 0)
    return int((count_descendants(part(anc), part(desc)).agg(F.sum("n")).first()[0] or 0) * one_in)
