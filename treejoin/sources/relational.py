"""Trees from keys: foreign-key hierarchies, parent edges and the recursive organisation forest.

Tag-only trees are coded from the preorder rank and the subtree size: s = 2 pre - level, e = s + 2 size - 1.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..storage import cut, table


def regions(df: DataFrame) -> DataFrame:
    """s and e from pre, size and level."""
    s = 2 * F.col("pre") - F.col("level")
    return df.withColumns({"s": s.cast("long"), "e": (s + 2 * F.col("size") - 1).cast("long")}).drop("pre", "size")


def running_before(df: DataFrame, keys: list[str], order: list[str], value: str, chunk: Column | None = None) -> DataFrame:
    """Adds `before`: the sum of value over earlier rows of the same keys.

    chunk: a coarse column that ascends with the order; then sums run within chunks, and over the chunks' totals, so that
    no window holds a whole large group.
    """
    sum_before = lambda w: F.coalesce(F.sum(value).over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    if chunk is None:
        return df.withColumn("before", sum_before(Window.partitionBy(*keys).orderBy(*order)))
    df = df.withColumn("_chunk", chunk)
    totals = df.groupBy(*keys, "_chunk").agg(F.sum(value).alias(value))
    totals = totals.withColumn("_base", sum_before(Window.partitionBy(*keys).orderBy("_chunk"))).drop(value)
    inner = df.withColumn("before", sum_before(Window.partitionBy(*keys, "_chunk").orderBy(*order)))
    return inner.join(totals, [*keys, "_chunk"]).withColumn("before", F.col("before") + F.col("_base")).drop("_chunk", "_base")


@dataclass
class Level:
    """A tag of a hierarchy: its rows, key, the parent's tag and key column, the sibling order and columns to keep.

    chunk: the numeric order column to part large sibling groups by, in steps of chunk_size.
    """

    tag: str
    rows: DataFrame
    key: str | None
    parent: str | None
    parent_key: str | None
    order: list[str]
    keep: list[str] = field(default_factory=list)
    chunk: str | None = None
    chunk_size: int = 100_000


def encode_relational(levels: list[Level]) -> dict[str, DataFrame]:
    """A list (doc, s, e, level, keep...) for each tag; roots come first in `levels`, parents before children.

    Sizes go up and offsets go down level by level; siblings of several tags stand in the order of `levels`. The document is
    the root's key. No recursion, and no window over a whole document.
    """
    by_tag = {x.tag: x for x in levels}
    children = {x.tag: [y for y in levels if y.parent == x.tag] for x in levels}
    sized: dict[str, DataFrame] = {}
    for x in reversed(levels):
        rows, size = x.rows, F.lit(1).cast("long")
        for y in children[x.tag]:
            sums = sized[y.tag].groupBy(F.col(y.parent_key).alias("_k")).agg(F.sum("size").alias(f"_{y.tag}"))
            rows = rows.join(sums, rows[x.key] == F.col("_k"), "left").drop("_k")
            size = size + F.coalesce(f"_{y.tag}", F.lit(0))
        sized[x.tag] = rows.withColumn("size", size)
    out: dict[str, DataFrame] = {}
    placed: dict[str, DataFrame] = {}
    for x in levels:
        if x.parent is None:
            placed[x.tag] = sized[x.tag].withColumns({"doc": F.col(x.key).cast("long"), "pre": F.lit(1).cast("long"), "level": F.lit(1)})
        else:
            up = by_tag[x.parent]
            earlier = [f"_{y.tag}" for y in children[x.parent][: [y.tag for y in children[x.parent]].index(x.tag)]]
            first = reduce(lambda a, c: a + F.coalesce(c, F.lit(0)), earlier, F.col("pre") + 1)
            parent = placed[x.parent].select(F.col(up.key).alias("_pk"), "doc", first.alias("_first"), (F.col("level") + 1).alias("level"))
            chunk = F.floor(F.col(x.chunk) / x.chunk_size) if x.chunk else None
            rows = running_before(sized[x.tag], [x.parent_key], x.order, "size", chunk)
            placed[x.tag] = rows.join(parent, rows[x.parent_key] == F.col("_pk")).withColumn("pre", F.col("_first") + F.col("before")).drop("_pk", "_first", "before")
        out[x.tag] = regions(placed[x.tag]).select("doc", "s", "e", "level", *x.keep)
    return out


def fk_forest(spark: SparkSession, sf_dir: str, root: str = "region") -> dict[str, DataFrame]:
    """region > nation > supplier, customer > orders > lineitem; root="customer" makes a small document a customer, root="world"
    puts all regions into one document."""
    t = lambda n: table(spark, sf_dir, n)
    line = t("lineitem")
    order = ["l_linenumber", *[c for c in line.columns if c not in ("l_orderkey", "l_linenumber")]]
    tail = [
        Level("orders", t("orders"), "o_orderkey", "customer", "o_custkey", ["o_orderkey"], ["o_orderkey", "o_orderstatus", "o_orderpriority", "o_totalprice"]),
        Level("lineitem", line, None, "orders", "l_orderkey", order, ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_returnflag", "l_quantity", "l_extendedprice"]),
    ]
    if root == "customer":
        return encode_relational([Level("customer", t("customer"), "c_custkey", None, None, ["c_custkey"], ["c_custkey", "c_mktsegment"]), *tail])
    top = [Level("region", t("region"), "r_regionkey", None, None, ["r_regionkey"], ["r_regionkey", "r_name"])]
    if root == "world":
        world = Level("world", spark.range(1).withColumnRenamed("id", "w_key"), "w_key", None, None, ["w_key"], ["w_key"])
        top = [world, Level("region", t("region").withColumn("w", F.lit(0)), "r_regionkey", "world", "w", ["r_regionkey"], ["r_regionkey", "r_name"])]
    return encode_relational(
        [
            *top,
            Level("nation", t("nation"), "n_nationkey", "region", "n_regionkey", ["n_nationkey"], ["n_nationkey", "n_name"]),
            Level("supplier", t("supplier"), "s_suppkey", "nation", "s_nationkey", ["s_suppkey"], ["s_suppkey"], "s_suppkey"),
            Level("customer", t("customer"), "c_custkey", "nation", "c_nationkey", ["c_custkey"], ["c_custkey", "c_mktsegment"], "c_custkey"),
            *tail,
        ]
    )


def encode_paths(nodes: DataFrame) -> DataFrame:
    """Regions of nodes with (doc, path array<bigint>, ...): the path of sibling ranks from the root to the node."""
    level = F.size("path")
    prefixes = nodes.select("doc", F.explode(F.transform(F.sequence(F.lit(1), level), lambda i: F.slice("path", 1, i))).alias("path"))
    sizes = prefixes.groupBy("doc", "path").agg(F.count(F.lit(1)).alias("size"))
    pre = F.row_number().over(Window.partitionBy("doc").orderBy("path"))
    out = nodes.withColumns({"pre": pre.cast("long"), "level": level}).join(sizes, ["doc", "path"])
    return regions(out)


def encode_edges(edges: DataFrame, order: str, max_depth: int = 64) -> DataFrame:
    """Regions of any forest of (id, parent, doc order column): one join a level, lineage cut every fourth level.

    Columns of the result: doc (the root's id), path, s, e, level and the columns of edges. Ids may not repeat; a node on a
    cycle has no root and is left out.
    """
    found = edges.where(F.col("parent").isNull()).withColumns({"doc": F.col("id").cast("long"), "path": F.array(F.col(order).cast("long"))})
    frontier, levels = found, [found]
    for depth in range(1, max_depth + 1):
        up = frontier.select(F.col("id").alias("_up"), "doc", F.col("path").alias("_path"))
        frontier = edges.join(up, F.col("parent") == F.col("_up")).withColumn("path", F.concat("_path", F.array(F.col(order).cast("long")))).drop("_up", "_path").select(found.columns)
        if depth % 4 == 0:
            frontier = cut(frontier)
        if frontier.isEmpty():
            return encode_paths(reduce(DataFrame.unionByName, levels))
        levels.append(frontier)
    raise ValueError(f"deeper than {max_depth} levels")


# The order of tags among siblings.
ORG_TAGS = ["manager", "department", "employee", "email"]


@dataclass(frozen=True)
class OrgShape:
    """Table sizes and knobs that fix the organisation forest: a node's parent follows from its tag and key alone."""

    n_s: int
    n_p: int
    roots: int
    heads: int
    fanout: int

    @classmethod
    def of(cls, spark: SparkSession, sf_dir: str, fanout: int, root_share: float, dept_roots: float) -> OrgShape:
        n_s, n_p = table(spark, sf_dir, "supplier").count(), table(spark, sf_dir, "part").count()
        return cls(n_s, n_p, math.ceil(root_share * n_s), math.ceil(dept_roots * n_p), fanout)

    def depth(self) -> int:
        """A bound on the levels: both chains shrink by the fanout, or end within their length."""
        steps = lambda n, first: n if self.fanout < 2 else 1 + math.ceil(math.log(max(n / max(first, 1), 1), self.fanout) + 2)
        return steps(self.n_s, self.roots) + steps(self.n_p, self.heads) + 2

    def parent(self, tag: Column, k: Column) -> tuple[Column, Column]:
        """Tag number (1 manager, 2 department, 3 employee; null for none) and key of the parent."""
        div = lambda x, y: F.call_function("div", x, F.lit(y))
        by_manager = F.when(tag == 1, k >= self.roots).when(tag == 2, k < self.heads).otherwise(k % 33 == 0)
        up = F.when((tag == 1) & ~by_manager, F.lit(None)).when(by_manager, 1).otherwise(2)
        key = F.when(tag == 1, div(k - self.roots, self.fanout))
        key = key.when((tag == 2) & by_manager, k % self.n_s).when(tag == 2, div(k - self.heads, self.fanout))
        key = key.when(by_manager, div(k, 33) % self.n_s).otherwise(k % self.n_p)
        return up, F.when(up.isNotNull(), key)


def org_edges(spark: SparkSession, sf_dir: str, fanout: int = 3, root_share: float = 0.4, dept_roots: float = 0.05, shape: OrgShape | None = None) -> DataFrame:
    """(tag, k, ptag, pk): nodes of the organisation forest and their parents, from the dense keys of three tables."""
    shape = shape or OrgShape.of(spark, sf_dir, fanout, root_share, dept_roots)
    s, p, c = (table(spark, sf_dir, n) for n in ("supplier", "part", "customer"))
    name = lambda t: F.get(F.array(*map(F.lit, ORG_TAGS)), t - 1)
    parts = []
    for number, rows, key in ((1, s, "s_suppkey"), (2, p, "p_partkey"), (3, c, "c_custkey")):
        up, pk = shape.parent(F.lit(number), F.col(key))
        parts.append(rows.select(F.lit(ORG_TAGS[number - 1]).alias("tag"), F.col(key).cast("long").alias("k"), name(up).alias("ptag"), pk.cast("long").alias("pk")))
    for rows, key, owner in ((c.where("c_mktsegment = 'BUILDING'"), "c_custkey", "employee"), (p.where("p_size <= 16"), "p_partkey", "department")):
        parts.append(rows.select(F.lit("email").alias("tag"), F.col(key).cast("long").alias("k"), F.lit(owner).alias("ptag"), F.col(key).cast("long").alias("pk")))
    return reduce(DataFrame.union, parts)


def org_forest(spark: SparkSession, sf_dir: str, fanout: int = 3, root_share: float = 0.4, dept_roots: float = 0.05) -> DataFrame:
    """NODE rows (doc, s, e, level, tag, k, ptag, pk) of the organisation forest; a document is a root manager.

    A node's path to its root is arithmetic on its key, folded in one expression: no join and no loop over levels.
    """
    shape = OrgShape.of(spark, sf_dir, fanout, root_share, dept_roots)
    edges = org_edges(spark, sf_dir, shape=shape)
    number = lambda c: F.array_position(F.array(*map(F.lit, ORG_TAGS)), c).cast("int")
    code = lambda t, k: (t.cast("long") * (1 << 40) + k).cast("long")
    state = lambda t, k, path: F.struct(t.cast("int").alias("t"), k.cast("long").alias("k"), path.alias("path"))

    def climb(at: Column, _: Column) -> Column:
        up, key = shape.parent(at["t"], at["k"])
        return F.when(at["t"].isNull(), at).otherwise(state(up, key, F.concat(F.array(code(at["t"], at["k"])), at["path"])))

    # the node itself first: an e-mail's parent is given, not computed; its place among siblings is by tag and key
    start = state(number(F.col("ptag")), F.col("pk"), F.array(code(number(F.col("tag")), F.col("k"))))
    folded = F.aggregate(F.sequence(F.lit(1), F.lit(shape.depth())), start, climb)
    nodes = edges.withColumn("path", folded["path"]).withColumn("doc", F.get("path", F.lit(0)) % (1 << 40))
    return encode_paths(nodes).drop("path")
