"""What structural joins are compared with: navigation, native inequality joins, stored closures, client-side cursors."""

from __future__ import annotations

from collections import Counter
from functools import reduce

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import REGION, is_child, is_descendant, prefixed
from ..storage import cut, shared_path, stored
from .joins import kernel_pairs, theta_pairs
from .kernels import Regions, stack_desc
from .window_joins import child_pairs

PAIR = ["doc", "a_s", "a_e", "a_level", "d_s", "d_e", "d_level"]


def with_parents(nodes: DataFrame) -> DataFrame:
    """nodes with parent_start, by one child join of the list with itself."""
    up = child_pairs(nodes.select(*REGION), nodes.select(*REGION)).select("doc", F.col("d_s").alias("s"), F.col("a_s").alias("parent_start"))
    return nodes.drop("parent_start").join(up, ["doc", "s"], "left")


def nav_up(nodes: DataFrame, anc: DataFrame, desc: DataFrame, axis: str = "descendant") -> tuple[DataFrame, int]:
    """Pairs, and nodes visited: from each descendant from parent to parent, one join a level until none is left."""
    step = nodes.select("doc", F.col("s").alias("at"), F.col("parent_start").alias("up"))
    names = [F.col(c) for c in ("doc", "s", "e", "level")]
    front = desc.select(*names).join(step, (F.col("s") == F.col("at")) & (step["doc"] == desc["doc"])).select(desc["doc"], "s", "e", "level", "up").where("up is not null")
    found, visited = [], 0
    targets = prefixed(anc.select(*REGION), "a_").withColumnRenamed("doc", "_doc")
    while True:
        front = cut(front)
        n = front.count()
        if not n:
            break
        visited += n
        hit = front.join(targets, (F.col("doc") == F.col("_doc")) & (F.col("up") == F.col("a_s")))
        found.append(hit.select("doc", "a_s", "a_e", "a_level", F.col("s").alias("d_s"), F.col("e").alias("d_e"), F.col("level").alias("d_level")))
        if axis == "child":
            break
        s2 = step.select(F.col("doc").alias("_doc"), "at", F.col("up").alias("_up"))
        front = front.join(s2, (F.col("doc") == F.col("_doc")) & (F.col("up") == F.col("at"))).select("doc", "s", "e", "level", F.col("_up").alias("up")).where("up is not null")
    return _union(found, anc), visited


def nav_down(nodes: DataFrame, anc: DataFrame, desc: DataFrame, axis: str = "descendant") -> tuple[DataFrame, int]:
    """Pairs, and nodes visited: from each ancestor to its children, or on through its whole subtree."""
    kids = nodes.select(F.col("doc").alias("_doc"), F.col("parent_start").alias("_up"), F.col("s").alias("_s"))
    front = prefixed(anc.select(*REGION), "a_").withColumn("at", F.col("a_s"))
    targets = prefixed(desc.select(*REGION), "d_").withColumnRenamed("doc", "_doc")
    found, visited = [], 0
    while True:
        front = front.join(kids, (F.col("doc") == F.col("_doc")) & (F.col("at") == F.col("_up"))).select("doc", "a_s", "a_e", "a_level", F.col("_s").alias("at"))
        front = cut(front)
        n = front.count()
        if not n:
            break
        visited += n
        found.append(front.join(targets, (F.col("doc") == F.col("_doc")) & (F.col("at") == F.col("d_s"))).select(*PAIR))
        if axis == "child":
            break
    return _union(found, anc), visited


def _union(found: list[DataFrame], like: DataFrame) -> DataFrame:
    empty = prefixed(like.select(*REGION).limit(0), "a_").select("doc", "a_s", "a_e", "a_level", F.col("a_s").alias("d_s"), F.col("a_e").alias("d_e"), F.col("a_level").alias("d_level"))
    return reduce(DataFrame.unionByName, found, empty)


BLOCK_BITS = 9


def _blocks(df: DataFrame, s: str, number: str) -> DataFrame:
    """A stored copy ranged by document and start, with the number of the block of 2 ** BLOCK_BITS neighbouring rows that a row is in."""
    n = df.count()
    ranged = df.repartitionByRange(1 + n // 100_000, "doc", s).sortWithinPartitions("doc", s)
    return stored(ranged.withColumn(number, F.shiftright(F.monotonically_increasing_id(), BLOCK_BITS)))


def theta_nested_loop(anc: DataFrame, desc: DataFrame, axis: str = "descendant") -> DataFrame:
    """Inequalities only, documents too, in a nested loop over blocks: every row meets every row of each block that its own may meet.

    Blocks meet by inequalities as well, on their first and last documents.
    """
    a, d = _blocks(prefixed(anc, "a_"), "a_s", "_a"), _blocks(prefixed(desc, "d_"), "d_s", "_d").withColumnRenamed("doc", "_doc")
    first = lambda df, block, doc, p: df.groupBy(block).agg(F.min(doc).alias(f"{p}min"), F.max(doc).alias(f"{p}max"))
    meet = first(a, "_a", "doc", "a_").join(first(d, "_d", "_doc", "d_"), (F.col("a_min") <= F.col("d_max")) & (F.col("a_max") >= F.col("d_min"))).select("_a", "_d")
    test = is_child() if axis == "child" else is_descendant()
    rows = d.join(meet, "_d").join(a, "_a").where((F.col("doc") <= F.col("_doc")) & (F.col("doc") >= F.col("_doc")) & test)
    return rows.select(*[c for c in a.columns if c != "_a"], *[c for c in d.columns if c not in ("_d", "_doc")])


def ranged_layout(df: DataFrame, files: int = 8) -> DataFrame:
    """A copy ranged and sorted by (doc, s, e), the counterpart of an index on positions, read back."""
    path = shared_path(df.sparkSession, "ranged")
    df.repartitionByRange(files, "doc", "s", "e").sortWithinPartitions("doc", "s", "e").write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def theta_ranged(anc: DataFrame, desc: DataFrame, axis: str = "descendant") -> DataFrame:
    """The native join over ranged copies."""
    return theta_pairs(ranged_layout(anc), ranged_layout(desc), axis)


def covering_layout(df: DataFrame, name: str, buckets: int = 8) -> DataFrame:
    """A covering copy, bucketed by doc and sorted, as the table `name`."""
    df.write.bucketBy(buckets, "doc").sortBy("doc", "s").mode("overwrite").saveAsTable(name)
    return df.sparkSession.table(name)


def theta_covering(anc: DataFrame, desc: DataFrame, axis: str = "descendant", name: str = "covering") -> DataFrame:
    """The native join over covering copies: both are bucketed alike, so nothing is exchanged."""
    return theta_pairs(covering_layout(anc, f"{name}_a"), covering_layout(desc, f"{name}_d"), axis, "merge")


def merge_scan(anc: DataFrame, desc: DataFrame, axis: str = "descendant") -> DataFrame:
    """The multi-predicate merge join: equality of documents and both inequalities in one merge, ancestors outside."""
    return kernel_pairs(anc, desc, "sweep_anc", axis)


def cursor_stack(anc: DataFrame, desc: DataFrame, axis: str = "descendant", max_rows: int = 5_000_000) -> tuple[np.ndarray, np.ndarray]:
    """Both lists fetched through cursors and joined in this process: index pairs. A bounded baseline, not a way to scale."""
    lists = []
    for df in (anc, desc):
        rows = []
        for r in df.select(*REGION).orderBy("doc", "s").toLocalIterator():
            rows.append(tuple(r))
            if len(rows) > max_rows:
                raise ValueError("list too large for a cursor")
        lists.append(Regions(*np.array(rows, np.int64).reshape(-1, 4).T))
    return stack_desc(*lists, axis == "child")


def iterated_child_joins(edges: DataFrame, max_depth: int = 64) -> DataFrame:
    """(anc, desc) of all pairs from parent-child pairs (anc, desc) alone: one join a level, new pairs only."""
    front, levels = edges, [edges]
    one = edges.select(F.col("anc").alias("_a"), F.col("desc").alias("_d"))
    for _ in range(max_depth):
        front = cut(front.join(one, F.col("desc") == F.col("_a")).select("anc", F.col("_d").alias("desc")))
        if front.isEmpty():
            return reduce(DataFrame.unionByName, levels)
        levels.append(front)
    raise ValueError(f"deeper than {max_depth} levels")


def recursive_sql(spark: SparkSession, edges: DataFrame) -> DataFrame:
    """The same by a recursive common table expression; stored, as the engine's limit on its rows is only lifted while it runs."""
    edges.createOrReplaceTempView("tree_edges")
    limit = "spark.sql.cteRecursionRowLimit"
    before = spark.conf.get(limit)
    spark.conf.set(limit, "-1")
    try:
        return stored(spark.sql("WITH RECURSIVE up(anc, desc) AS (SELECT anc, desc FROM tree_edges UNION ALL SELECT up.anc, e.desc FROM up JOIN tree_edges e ON up.desc = e.anc) SELECT anc, desc FROM up"))
    finally:
        spark.conf.set(limit, before)


def store_closure(edges: DataFrame) -> DataFrame:
    """The ancestor table: all (anc, desc) pairs, made once, written ranged by ancestor, and read back."""
    path = shared_path(edges.sparkSession, "closure")
    iterated_child_joins(edges).repartitionByRange("anc").sortWithinPartitions("anc", "desc").write.parquet(path)
    return edges.sparkSession.read.schema(edges.select("anc", "desc").schema).parquet(path)


def inverted_only(postings: DataFrame, left: str, right: str) -> DataFrame:
    """(doc, a_s, d_s): what an index of word starts alone can say: the right word comes after the left one.

    Without ends it can't tell a word inside from one behind, so it gives more pairs than there are.
    """
    a, d = (postings.where(F.col("word") == w).select("doc", F.col("s").alias(c)) for w, c in ((left, "a_s"), (right, "d_s")))
    return a.join(d, "doc").where("a_s < d_s")


def closure_join(closure: DataFrame, anc: DataFrame, desc: DataFrame) -> DataFrame:
    """Pairs by two equi-joins with a stored table of all (anc, desc) pairs; lists have an id."""
    return closure.join(anc.select(F.col("id").alias("anc")), "anc").join(desc.select(F.col("id").alias("desc")), "desc").select("anc", "desc")


def comparisons(anc: DataFrame, desc: DataFrame) -> DataFrame:
    """One row: comparisons of a native join by document (sum of |A| |D|) and rows that a one-pass join reads."""
    a, d = (df.groupBy("doc").agg(F.count(F.lit(1)).alias(n)) for df, n in ((anc, "n_a"), (desc, "n_d")))
    both = a.join(d, "doc", "full")
    return both.agg(F.sum(F.coalesce(F.col("n_a") * F.col("n_d"), F.lit(0))).cast("long").alias("theta"), F.sum(F.coalesce("n_a", F.lit(0)) + F.coalesce("n_d", F.lit(0))).cast("long").alias("one_pass"))


def counters_of(kernel, anc: Regions, desc: Regions, child: bool = False, **options) -> Counter:
    count: Counter = Counter()
    kernel(anc, desc, child, count=count, **options)
    return count
