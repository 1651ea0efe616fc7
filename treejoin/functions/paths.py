"""What users of trees ask of nodes: paths, sizes, siblings, order and proximity."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..model import REGION, prefixed
from ..operators.baselines import with_parents
from ..operators.window_joins import count_descendants, descendant_pairs


def node_paths(nodes: DataFrame) -> DataFrame:
    """(doc, s, path): the tags from the root to each node, joined by slashes."""
    n = nodes.where("tag is not null").select(*REGION, "tag")
    pairs = descendant_pairs(n, n)
    up = pairs.groupBy("doc", "d_s").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("a_s", "a_tag"))), lambda x: x["a_tag"]), "/").alias("up"))
    out = n.join(up.withColumnRenamed("d_s", "s"), ["doc", "s"], "left")
    return out.select("doc", "s", F.concat(F.coalesce(F.concat("up", F.lit("/")), F.lit("")), "tag").alias("path"))


def subtree_sizes(nodes: DataFrame) -> DataFrame:
    """(doc, s, n): nodes under each node, itself included; leaves count 1."""
    counts = count_descendants(nodes, nodes).withColumnRenamed("n", "_n")
    return nodes.select("doc", "s").join(counts, ["doc", "s"], "left").select("doc", "s", (F.coalesce("_n", F.lit(0)) + 1).alias("n"))


def sibling_ranks(nodes: DataFrame) -> DataFrame:
    """(doc, s, rank, fanout): place among the siblings, from 1, and number of children."""
    p = with_parents(nodes.select(*REGION))
    rank = F.row_number().over(Window.partitionBy("doc", F.coalesce("parent_start", F.lit(-1))).orderBy("s"))
    kids = p.where("parent_start is not null").groupBy("doc", F.col("parent_start").alias("s")).agg(F.count(F.lit(1)).alias("fanout"))
    return p.withColumn("rank", rank.cast("long")).join(kids, ["doc", "s"], "left").select("doc", "s", "rank", F.coalesce("fanout", F.lit(0)).alias("fanout"))


def near_pairs(left: DataFrame, right: DataFrame, k: int) -> DataFrame:
    """Pairs where the right node starts 1 to k positions after the left one ends: an equi-join on stretches of k positions."""
    a = prefixed(left.select(*REGION), "a_").withColumn("_b", F.explode(F.array(F.floor(F.col("a_e") / k), F.floor(F.col("a_e") / k) + 1)))
    d = prefixed(right.select(*REGION), "d_").withColumnRenamed("doc", "_doc").withColumn("_c", F.floor(F.col("d_s") / k))
    on = (F.col("doc") == F.col("_doc")) & (F.col("_b") == F.col("_c"))
    return a.join(d, on).where((F.col("d_s") > F.col("a_e")) & (F.col("d_s") - F.col("a_e") <= k)).drop("_doc", "_b", "_c")


def common_ancestors(nodes: DataFrame, left: DataFrame, right: DataFrame) -> DataFrame:
    """(doc, x_s, y_s, a_s): the lowest node of `nodes` above each pair of a node of left and one of right that share one.

    Below each node both lists are grouped by the branch that they're in; only groups of different branches are paired, so
    the work is that of the result.
    """

    def grouped(df: DataFrame, name: str) -> DataFrame:
        up = descendant_pairs(nodes.select(*REGION), df.select(*REGION))
        branch = F.lead("a_s").over(Window.partitionBy("doc", "d_s").orderBy("a_level"))  # null: no node of `nodes` between
        return up.withColumn("branch", branch).groupBy("doc", "a_s", "branch").agg(F.collect_list("d_s").alias(name))

    x, y = grouped(left, "xs"), grouped(right, "ys").withColumnsRenamed({"doc": "_doc", "a_s": "_a", "branch": "_branch"})
    apart = F.col("branch").isNull() | F.col("_branch").isNull() | (F.col("branch") != F.col("_branch"))
    both = x.join(y, (F.col("doc") == F.col("_doc")) & (F.col("a_s") == F.col("_a")) & apart)
    return both.select("doc", "a_s", F.explode("xs").alias("x_s"), "ys").select("doc", "x_s", F.explode("ys").alias("y_s"), "a_s")
