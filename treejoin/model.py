"""Region-coded tree nodes: column contract, containment predicates and validation.

A node is (doc, s, e, level): its document, the positions of its start and end and its depth (root 1). Containment is strict
on both sides, a node is never its own ancestor, texts have s = e and are never ancestors. Lists are bags: rows that repeat
give pairs that repeat in the kernel joins; the window joins need one row per (doc, s) in each list.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

REGION = ("doc", "s", "e", "level")
NODE = T.StructType(
    [
        T.StructField("doc", T.LongType()), T.StructField("s", T.LongType()), T.StructField("e", T.LongType()), T.StructField("level", T.IntegerType()),
        T.StructField("kind", T.StringType()), T.StructField("tag", T.StringType()), T.StructField("text", T.StringType()),
        T.StructField("attrs", T.MapType(T.StringType(), T.StringType())), T.StructField("parent_start", T.LongType()),
    ]
)


def require(df: DataFrame, columns: tuple[str, ...] = REGION) -> DataFrame:
    missing = [c for c in columns if c not in df.columns]
    if missing:
        raise ValueError(f"not a region list, it lacks {missing}")
    return df


def is_descendant(a: str = "a_", d: str = "d_") -> Column:
    """Column test on prefixed regions of one document: d lies inside a."""
    return (F.col(a + "s") < F.col(d + "s")) & (F.col(d + "e") < F.col(a + "e"))


def is_child(a: str = "a_", d: str = "d_") -> Column:
    return is_descendant(a, d) & (F.col(d + "level") == F.col(a + "level") + 1)


def is_descendant_prepost(a: str = "a_", d: str = "d_") -> Column:
    """The same test on preorder and postorder ranks."""
    return (F.col(d + "pre") > F.col(a + "pre")) & (F.col(d + "post") < F.col(a + "post"))


def precedes(a: str = "a_", d: str = "d_") -> Column:
    """a ends before d starts."""
    return F.col(a + "e") < F.col(d + "s")


def within_distance(k: int, a: str = "a_", d: str = "d_") -> Column:
    """d starts at most k positions after a ends."""
    return precedes(a, d) & (F.col(d + "s") - F.col(a + "e") <= k)


def prefixed(df: DataFrame, prefix: str) -> DataFrame:
    """All columns but doc under a prefix."""
    return df.select("doc", *[F.col(c).alias(prefix + c) for c in df.columns if c != "doc"])


def validate_regions(nodes: DataFrame) -> DataFrame:
    """Rows (doc, s, problem) that break an invariant: unique starts, s <= e, no shared ends, nesting, levels."""
    require(nodes)
    order = Window.partitionBy("doc").orderBy("s")
    end = Window.partitionBy("doc").orderBy("e")
    n = nodes.select(*REGION)
    n = n.withColumns({"same_s": F.lag("s").over(order) == F.col("s"), "same_e": (F.lag("e").over(end) == F.col("e"))})
    opens = n.select("doc", F.col("s").alias("pos"), F.lit(1).alias("step"), "s", "e", "level").union(n.where("s < e").select("doc", "e", F.lit(-1), "s", "e", "level"))
    depth = opens.withColumn("depth", F.sum(F.when(F.col("s") < F.col("e"), F.col("step")).otherwise(0)).over(Window.partitionBy("doc").orderBy("pos", F.desc("step")).rowsBetween(Window.unboundedPreceding, 0)))
    closed = depth.where("step = -1").select("doc", F.col("s"), F.col("depth").alias("at_close"), "level")
    opened = depth.where("step = 1").select("doc", "s", F.col("depth").alias("at_open"), "e", "level")
    level = opened.where(F.col("level") != F.col("at_open") + F.when(F.col("s") == F.col("e"), 1).otherwise(0)).select("doc", "s", F.lit("level").alias("problem"))
    nest = closed.where(F.col("at_close") != F.col("level") - 1).select("doc", "s", F.lit("nesting").alias("problem"))
    parts = [
        n.where("same_s").select("doc", "s", F.lit("start").alias("problem")),
        n.where("same_e").select("doc", "s", F.lit("end").alias("problem")),
        n.where("s > e").select("doc", "s", F.lit("order").alias("problem")),
    ]
    out = level.union(nest)
    for p in parts:
        out = out.union(p)
    return out


def to_prepost(nodes: DataFrame) -> DataFrame:
    """Preorder and postorder ranks in place of s and e; other columns stay."""
    pre = F.row_number().over(Window.partitionBy("doc").orderBy("s")).cast("long")
    post = F.row_number().over(Window.partitionBy("doc").orderBy("e", F.desc("s"))).cast("long")
    return nodes.withColumns({"pre": pre, "post": post}).drop("s", "e")


def from_prepost(nodes: DataFrame) -> DataFrame:
    """Regions from ranks of a whole tree: a subtree holds post - pre + level nodes."""
    s = 2 * F.col("pre") - F.col("level")
    size = F.col("post") - F.col("pre") + F.col("level")
    return nodes.withColumns({"s": s.cast("long"), "e": (s + 2 * size - 1).cast("long")}).drop("pre", "post")
