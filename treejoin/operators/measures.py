"""Cost measures as queries over the lists; they equal the kernels' counters."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .window_joins import count_ancestors


def _count_before(marks: DataFrame, probes: DataFrame, name: str) -> DataFrame:
    """probes (doc, pos, ...) with the number of marks (doc, pos) at smaller positions."""
    rows = marks.select("doc", "pos", F.lit(1).alias("_m"), F.lit(1).alias("_role"))
    cols = [c for c in probes.columns if c not in ("doc", "pos")]
    both = rows.select("*", *[F.lit(None).cast(probes.schema[c].dataType).alias(c) for c in cols]).unionByName(probes.withColumns({"_m": F.lit(0), "_role": F.lit(0)}))
    run = F.sum("_m").over(Window.partitionBy("doc").orderBy("pos", "_role").rowsBetween(Window.unboundedPreceding, 0))
    return both.withColumn(name, run).where("_role = 0").drop("_m", "_role")


def inspect_sweep_anc(anc: DataFrame, desc: DataFrame) -> DataFrame:
    """n: descendants that the ancestor-outer sweep looks at, the same for both axes."""
    a = anc.where("s < e")
    marks = desc.select("doc", F.col("s").alias("pos"))
    probes = a.select("doc", F.col("s").alias("pos"), F.lit(-1).alias("sign")).union(a.select("doc", "e", F.lit(1)))
    return _count_before(marks, probes, "before").agg(F.coalesce(F.sum(F.col("sign") * F.col("before")), F.lit(0)).cast("long").alias("n"))


def inspect_sweep_desc(anc: DataFrame, desc: DataFrame) -> DataFrame:
    """n: ancestors that the descendant-outer sweep looks at: started before d, behind the prefix that is over by then."""
    a = anc.where("s < e")
    over = a.select("doc", F.max("e").over(Window.partitionBy("doc").orderBy("s").rowsBetween(Window.unboundedPreceding, 0)).alias("pos"))
    probes = desc.select("doc", F.col("s").alias("pos"))
    started = _count_before(a.select("doc", F.col("s").alias("pos")), probes, "n")
    ended = _count_before(over, probes, "n")
    total = lambda df: F.coalesce(F.sum("n"), F.lit(0))
    return started.select("n").union(ended.select(-F.col("n"))).agg(total(None).cast("long").alias("n"))


def stack_height(anc: DataFrame) -> DataFrame:
    """n: the most ancestors open at once."""
    a = anc.where("s < e")
    steps = a.select("doc", F.col("s").alias("pos"), F.lit(1).alias("step")).union(a.select("doc", "e", F.lit(-1)))
    run = F.sum("step").over(Window.partitionBy("doc").orderBy("pos").rowsBetween(Window.unboundedPreceding, 0))
    return steps.withColumn("open", run).agg(F.coalesce(F.max("open"), F.lit(0)).cast("long").alias("n"))


def held_total(anc: DataFrame, desc: DataFrame) -> DataFrame:
    """n: pairs that the ancestor-ordered stack holds back, those whose ancestor has an ancestor in the list."""
    return count_ancestors(anc, desc).agg(F.coalesce(F.sum(F.greatest(F.col("n") - 1, F.lit(0))), F.lit(0)).cast("long").alias("n"))


def tag_counts(nodes: DataFrame) -> DataFrame:
    return nodes.where("tag is not null").groupBy("tag").agg(F.count(F.lit(1)).alias("n"))


def selectivity(nodes: DataFrame, predicate: Column) -> DataFrame:
    """n, total and the share of nodes that a predicate chooses."""
    return nodes.agg(F.sum(predicate.cast("int")).cast("long").alias("n"), F.count(F.lit(1)).alias("total"), F.round(F.avg(predicate.cast("double")), 6).alias("share"))


def io_pages(rows: int, result: int, page_bytes: int = 8192, row_bytes: int = 28) -> int:
    """Pages that a one-pass join reads and writes."""
    per_page = page_bytes // row_bytes
    return -(-rows // per_page) + -(-result // per_page)
