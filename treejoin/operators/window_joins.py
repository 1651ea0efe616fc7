"""Structural joins, existence tests and counts by windows over one sorted list: no join operator, no Python.

The nearest preceding node one level up is the only possible parent, and at each level above a node at most one node can be
its ancestor. So a window's last value replaces the stack. With slice_rows, giant documents are cut at every so many rows, and
windows never hold more than a slice.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..model import REGION, require
from .slicing import sliced


def _row(df: DataFrame, prefix: str):
    return F.struct(*[F.col(c).alias(prefix + c) for c in df.columns if c not in ("doc", "slice")])


def _tagged(anc: DataFrame, desc: DataFrame, a_key, d_key) -> DataFrame:
    """Both sliced lists as rows (doc, slice, key, s, role, a, d); the descendant role comes first at equal positions."""
    a_type, d_type = anc.select(_row(anc, "a_").alias("x")).schema["x"].dataType, desc.select(_row(desc, "d_").alias("x")).schema["x"].dataType
    a = anc.select("doc", "slice", a_key.alias("key"), "s", F.lit(1).alias("role"), _row(anc, "a_").alias("a"), F.lit(None).cast(d_type).alias("d"))
    d = desc.select("doc", "slice", d_key.alias("key"), "s", F.lit(0).alias("role"), F.lit(None).cast(a_type).alias("a"), _row(desc, "d_").alias("d"))
    return a.unionByName(d)


def _before(*keys: str):
    return Window.partitionBy("doc", "slice", *keys).orderBy("s", "role").rowsBetween(Window.unboundedPreceding, -1)


def _last_open(rows: DataFrame) -> DataFrame:
    """For each descendant row the last ancestor row of its key before it, kept if it is still open."""
    found = rows.withColumn("a", F.last("a", ignorenulls=True).over(_before("key"))).where((F.col("role") == 0) & F.col("a").isNotNull())
    return found.where(F.col("a.a_e") > F.col("d.d_e")).select("doc", "a.*", "d.*")


def child_pairs(anc: DataFrame, desc: DataFrame, slice_rows: int | None = None) -> DataFrame:
    """Parent-child pairs: one exchange, one sort, one window; slice_rows cuts giant documents."""
    require(anc), require(desc)
    a, d = sliced(anc.where("s < e"), desc, slice_rows)
    return _last_open(_tagged(a, d, F.col("level") + 1, F.col("level")))


def descendant_pairs(anc: DataFrame, desc: DataFrame, slice_rows: int | None = None) -> DataFrame:
    """Ancestor-descendant pairs: as for children, once for each level that ancestors of the slice have.

    Only regions are spread over the levels; other columns of descendants come back by (doc, s).
    """
    require(anc), require(desc)
    narrow = desc.select(*REGION)
    a, d = sliced(anc.where("s < e"), narrow, slice_rows)
    levels = a.groupBy("doc", "slice").agg(F.collect_set("level").alias("_levels"))
    spread = d.join(levels, ["doc", "slice"]).withColumn("_key", F.explode(F.filter("_levels", lambda x: x < F.col("level")))).drop("_levels")
    a_type, d_type = a.select(_row(a, "a_").alias("x")).schema["x"].dataType, d.select(_row(d, "d_").alias("x")).schema["x"].dataType
    rows = a.select("doc", "slice", F.col("level").alias("key"), "s", F.lit(1).alias("role"), _row(a, "a_").alias("a"), F.lit(None).cast(d_type).alias("d"))
    rows = rows.union(spread.select("doc", "slice", F.col("_key").alias("key"), "s", F.lit(0).alias("role"), F.lit(None).cast(a_type).alias("a"), _row(d, "d_").alias("d")))
    pairs = _last_open(rows)
    more = [c for c in desc.columns if c not in REGION]
    if not more:
        return pairs
    payload = desc.select(F.col("doc").alias("_doc"), F.col("s").alias("_s"), *[F.col(c).alias("d_" + c) for c in more])
    out = pairs.join(payload, (F.col("doc") == F.col("_doc")) & (F.col("d_s") == F.col("_s"))).drop("_doc", "_s")
    return out.select("doc", *["a_" + c for c in anc.columns if c != "doc"], *["d_" + c for c in desc.columns if c != "doc"])


def semi_desc(anc: DataFrame, desc: DataFrame, axis: str = "descendant", anti: bool = False, slice_rows: int | None = None) -> DataFrame:
    """The descendants that have an ancestor (a parent) in A, or that have none; one row a node, no pairs."""
    a, d = sliced(anc.where("s < e").select(*REGION), desc, slice_rows)
    if axis == "child":
        rows = _tagged(a, d, F.col("level") + 1, F.col("level"))
        reach = F.last("a.a_e", ignorenulls=True).over(_before("key"))
    else:
        rows = _tagged(a, d, F.lit(0), F.lit(0))
        reach = F.max("a.a_e").over(_before())
    has = F.coalesce(F.col("reach") > F.col("d.d_e"), F.lit(False))
    out = rows.withColumn("reach", reach).where("role = 0").where(~has if anti else has)
    return out.select("doc", *[F.col(f"d.d_{c}").alias(c) for c in desc.columns if c != "doc"]).select(*desc.columns)


def semi_anc(anc: DataFrame, desc: DataFrame, axis: str = "descendant", anti: bool = False, slice_rows: int | None = None) -> DataFrame:
    """The ancestors that have a descendant (a child) in D, or that have none."""
    if axis == "child":
        hit = child_pairs(anc.select(*REGION), desc.select(*REGION), slice_rows).select("doc", F.col("a_s").alias("s")).distinct()
        return anc.join(hit, ["doc", "s"], "left_anti" if anti else "left_semi").select(*anc.columns)
    a, d = sliced(anc, desc.select(*REGION), slice_rows)
    rows = _tagged(a, d, F.lit(0), F.lit(0))
    # read backwards: the last descendant start seen is the next one after this node, or the first of a later slice
    frame = Window.partitionBy("doc", "slice").orderBy(F.desc("s"), F.desc("role")).rowsBetween(Window.unboundedPreceding, -1)
    has = F.coalesce(F.col("next") < F.col("a.a_e"), F.lit(False))
    found = rows.withColumn("next", F.last("d.d_s", ignorenulls=True).over(frame)).where("role = 1").withColumn("has", has)
    if slice_rows:  # an ancestor has a row for each slice that it reaches into
        hit = found.where("has").select("doc", "s").distinct()
        return anc.join(hit, ["doc", "s"], "left_anti" if anti else "left_semi").select(*anc.columns)
    out = found.where(~F.col("has") if anti else F.col("has"))
    return out.select("doc", *[F.col(f"a.a_{c}").alias(c) for c in anc.columns if c != "doc"]).select(*anc.columns)


def count_descendants(anc: DataFrame, desc: DataFrame, slice_rows: int | None = None) -> DataFrame:
    """(doc, s, n): descendants of each ancestor, as the difference of a running count at its end and its start.

    In a slice that an ancestor only reaches into, both are taken within the slice; slices add up.
    """
    a, d = sliced(anc.where("s < e").select(*REGION), desc.select(*REGION), slice_rows)
    steps = d.select("doc", "slice", F.col("s").alias("pos"), F.lit(0).alias("role"), F.lit(1).alias("step"), F.lit(None).cast("long").alias("own"))
    steps = steps.union(a.select("doc", "slice", "s", F.lit(1), F.lit(0), "s")).union(a.select("doc", "slice", "e", F.lit(1), F.lit(0), "s"))
    run = F.sum("step").over(Window.partitionBy("doc", "slice").orderBy("pos", "role").rowsBetween(Window.unboundedPreceding, 0))
    ends = steps.withColumn("run", run).where(F.col("own").isNotNull())
    parts = ends.groupBy("doc", "slice", F.col("own").alias("s")).agg((F.max("run") - F.min("run")).cast("long").alias("n"))
    return parts.groupBy("doc", "s").agg(F.sum("n").alias("n")) if slice_rows else parts.drop("slice")


def count_ancestors(anc: DataFrame, desc: DataFrame, slice_rows: int | None = None) -> DataFrame:
    """(doc, s, n): open ancestors at each descendant."""
    a, d = sliced(anc.where("s < e").select(*REGION), desc.select(*REGION), slice_rows)
    steps = a.select("doc", "slice", F.col("s").alias("pos"), F.lit(2).alias("role"), F.lit(1).alias("step")).union(a.select("doc", "slice", "e", F.lit(1), F.lit(-1)))
    steps = steps.union(d.select("doc", "slice", "s", F.lit(0), F.lit(0)))
    run = F.sum("step").over(Window.partitionBy("doc", "slice").orderBy("pos", "role").rowsBetween(Window.unboundedPreceding, 0))
    return steps.withColumn("n", F.coalesce(run, F.lit(0)).cast("long")).where("role = 0").select("doc", F.col("pos").alias("s"), "n")


def nearest_ancestor(anc: DataFrame, desc: DataFrame, outermost: bool = False, slice_rows: int | None = None) -> DataFrame:
    """(doc, d_s, a_s): the innermost, or the outermost, ancestor of each descendant that has one."""
    pairs = descendant_pairs(anc.select(*REGION), desc.select(*REGION), slice_rows)
    return pairs.groupBy("doc", "d_s").agg((F.min if outermost else F.max)("a_s").alias("a_s"))
