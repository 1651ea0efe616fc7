"""Registered queries of the structural joins: encoders, lists, algorithms, baselines, measures and experiment workloads."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import oracle
from .functions import paths
from .model import REGION, to_prepost
from .operators import baselines, measures, slicing
from .operators.joins import kernel_pairs, structural_join, theta_pairs
from .operators.window_joins import count_ancestors, count_descendants, nearest_ancestor
from .plans.choose import list_stats
from .plans.pattern import match
from .sources import markup, relational, synthetic, text
from .storage import cut, stored, table
from .streaming import regions as streaming

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}


def query(f: Query) -> Query:
    QUERIES[f.__name__] = f
    return f


def _html(spark: SparkSession, sf_dir: str, **options) -> DataFrame:
    return markup.encode_html(table(spark, sf_dir, "pages"), **options)


def _tag(nodes: DataFrame, tag: str, *more: str) -> DataFrame:
    return nodes.where(F.col("tag") == tag).select(*REGION, *more)


def _both(nodes: DataFrame, a: str, d: str, *more: str) -> tuple[DataFrame, DataFrame]:
    return _tag(nodes, a, *more), _tag(nodes, d, *more)


# -- foreign keys


@query
def fk_child_customer_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    fk = relational.fk_forest(spark, sf_dir)
    pairs = structural_join(stored(fk["customer"]), stored(fk["orders"].select(*REGION, "o_orderkey")), axis="child", slice_rows=slicing.ROWS)
    return pairs.select(F.col("a_c_custkey").alias("c_custkey"), F.col("d_o_orderkey").alias("o_orderkey"))


@query
def fk_child_returned_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    fk = relational.fk_forest(spark, sf_dir, root="customer")
    pairs = structural_join(fk["orders"], fk["lineitem"].where("l_returnflag = 'R'"), axis="child")
    return pairs.groupBy(F.col("a_o_orderkey").alias("o_orderkey")).agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("d_l_quantity").cast("long")).cast("long").alias("quantity"))


@query
def fk_desc_region_lineitem(spark: SparkSession, sf_dir: str) -> DataFrame:
    fk = relational.fk_forest(spark, sf_dir)
    pairs = structural_join(stored(fk["region"]), stored(fk["lineitem"].select(*REGION, "l_quantity")), algorithm="level_window", slice_rows=slicing.ROWS)
    return pairs.groupBy(F.col("a_r_name").alias("r_name")).agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("d_l_quantity").cast("long")).cast("long").alias("quantity"))


@query
def fk_desc_nation_urgent(spark: SparkSession, sf_dir: str) -> DataFrame:
    fk = relational.fk_forest(spark, sf_dir)
    pairs = structural_join(stored(fk["nation"]), stored(fk["orders"].where("o_orderpriority = '1-URGENT'").select(*REGION, "o_orderkey")), algorithm="level_window", slice_rows=slicing.ROWS)
    return pairs.select(F.col("a_n_name").alias("n_name"), F.col("d_o_orderkey").alias("o_orderkey"))


@query
def one_document_ad(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All tables under one root: one document of any size, joined in slices."""
    fk = relational.fk_forest(spark, sf_dir, root="world")
    pairs = structural_join(stored(fk["region"]), stored(fk["lineitem"].select(*REGION, "l_quantity")), algorithm="level_window", slice_rows=10_000)
    return pairs.groupBy(F.col("a_r_name").alias("r_name")).agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("d_l_quantity").cast("long")).cast("long").alias("quantity"))


@query
def encode_fk(spark: SparkSession, sf_dir: str) -> DataFrame:
    fk = relational.fk_forest(spark, sf_dir, root="customer")
    return fk["customer"].select("c_custkey", "s", "e", "level")


@query
def rollup_revenue(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Quantities rolled up over region and nation, through ancestor-descendant joins."""
    fk = relational.fk_forest(spark, sf_dir)
    nations = structural_join(fk["region"], fk["nation"], axis="child")
    nations = nations.select("doc", *[F.col(f"d_{c}").alias(c) for c in REGION[1:]], F.col("a_r_name").alias("r_name"), F.col("d_n_name").alias("n_name"))
    lines = structural_join(stored(nations), stored(fk["lineitem"].select(*REGION, "l_quantity")), algorithm="level_window", slice_rows=slicing.ROWS)
    return lines.rollup(F.col("a_r_name").alias("r_name"), F.col("a_n_name").alias("n_name")).agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("d_l_quantity").cast("long")).cast("long").alias("quantity"))


# -- the organisation forest


def _org(spark: SparkSession, sf_dir: str) -> DataFrame:
    return relational.org_forest(spark, sf_dir)


def _org_pairs(spark: SparkSession, sf_dir: str, a: str, d: str, axis: str, algorithm: str = "auto", **options) -> DataFrame:
    left, right = _both(_org(spark, sf_dir), a, d, "k", "ptag")
    if algorithm == "merge_scan":
        pairs = baselines.merge_scan(left, right, axis)
    else:
        pairs = structural_join(left, right, axis=axis, algorithm=algorithm, **options)
    return pairs.select(F.col("a_k").alias("a_k"), F.col("d_k").alias("d_k"), F.col("d_ptag").alias("d_ptag"))


#: The simple queries of the experiments, and the self-nesting ones.
ORG_EDGES = {
    "qs1": ("employee", "email", "child"), "qs2": ("employee", "email", "descendant"), "qs3": ("manager", "department", "child"),
    "qs4": ("manager", "department", "descendant"), "qs5": ("manager", "employee", "child"), "qs6": ("manager", "employee", "descendant"),
    "self_manager": ("manager", "manager", "descendant"), "self_department": ("department", "department", "descendant"), "department_email": ("department", "email", "child"),
}
for _name, _edge in ORG_EDGES.items():
    QUERIES[_name] = partial(_org_pairs, a=_edge[0], d=_edge[1], axis=_edge[2])
for _algorithm in ("sweep_anc", "sweep_desc", "stack_desc", "stack_anc", "level_window", "dyadic", "theta"):
    QUERIES[f"{_algorithm}_ad"] = partial(_org_pairs, a="manager", d="employee", axis="descendant", algorithm=_algorithm)
    QUERIES[f"{_algorithm}_pc"] = partial(_org_pairs, a="manager", d="employee", axis="child", algorithm=_algorithm)
QUERIES["sliced_ad"] = partial(_org_pairs, a="department", d="employee", axis="descendant", algorithm="stack_desc", slices=4)
QUERIES["left_pairs"] = partial(_org_pairs, a="department", d="employee", axis="child", how="left")
QUERIES["right_pairs"] = partial(_org_pairs, a="manager", d="department", axis="child", how="right")


def _org_chain(spark: SparkSession, sf_dir: str, first: str, strategy: str, algorithm: str = "auto") -> DataFrame:
    nodes = _org(spark, sf_dir).withColumns({"kind": F.lit("elem"), "text": F.lit(None).cast("string"), "attrs": F.create_map().cast("map<string,string>")})
    found = match(nodes, first, strategy, algorithm)
    keys = nodes.select("doc", F.col("s").alias("_s"), "k")
    for i in range(3):
        found = found.join(keys.select("doc", F.col("_s").alias(f"n{i}"), F.col("k").alias(f"k{i}")), ["doc", f"n{i}"])
    return found.select("k0", "k1", "k2")


for _strategy in ("stitch", "A2", "D2"):
    QUERIES["qc1" if _strategy == "stitch" else f"qc1_{_strategy.lower()}"] = partial(_org_chain, first="manager/employee/email", strategy=_strategy)
    if _strategy != "stitch":
        QUERIES[f"qc1_{_strategy.lower()}_sweep"] = partial(_org_chain, first="manager/employee/email", strategy=_strategy, algorithm="sweep")
        QUERIES[f"qc2_{_strategy.lower()}_sweep"] = partial(_org_chain, first="manager//employee/email", strategy=_strategy, algorithm="sweep")
    QUERIES["qc2" if _strategy == "stitch" else f"qc2_{_strategy.lower()}"] = partial(_org_chain, first="manager//employee/email", strategy=_strategy)


def _org_list(spark: SparkSession, sf_dir: str, a: str, d: str, axis: str, how: str) -> DataFrame:
    left, right = _both(_org(spark, sf_dir), a, d, "k", "ptag")
    return structural_join(left, right, axis=axis, how=how).select("k", "ptag")


QUERIES["qc1_auto"] = partial(_org_chain, first="manager/employee/email", strategy="auto")
QUERIES["qc2_auto"] = partial(_org_chain, first="manager//employee/email", strategy="auto")
for _axis, _short in (("descendant", "ad"), ("child", "pc")):
    QUERIES[f"merge_scan_{_short}"] = partial(_org_pairs, a="manager", d="employee", axis=_axis, algorithm="merge_scan")
for _how in ("left_semi", "left_anti", "right_semi", "right_anti"):
    for _axis in ("child", "descendant"):
        QUERIES[f"{_how}_{_axis}"] = partial(_org_list, a="department", d="employee" if _how[0] == "l" else "department", axis=_axis, how=_how)


def _keyed(counts: DataFrame, nodes: DataFrame) -> DataFrame:
    return counts.join(nodes.select("doc", "s", "k"), ["doc", "s"]).select("k", "n")


@query
def count_desc(spark: SparkSession, sf_dir: str) -> DataFrame:
    a, d = _both(_org(spark, sf_dir), "department", "employee", "k")
    return _keyed(count_descendants(a, d), a)


@query
def count_anc(spark: SparkSession, sf_dir: str) -> DataFrame:
    a, d = _both(_org(spark, sf_dir), "department", "employee", "k")
    return _keyed(count_ancestors(a, d), d)


def _org_extreme(spark: SparkSession, sf_dir: str, outermost: bool) -> DataFrame:
    a, d = _both(_org(spark, sf_dir), "department", "employee", "k")
    found = nearest_ancestor(a, d, outermost)
    a, d = a.select("doc", F.col("s").alias("a_s"), F.col("k").alias("a_k")), d.select("doc", F.col("s").alias("d_s"), F.col("k").alias("d_k"))
    return found.join(a, ["doc", "a_s"]).join(d, ["doc", "d_s"]).select("a_k", "d_k")


QUERIES["nearest_ancestor"] = partial(_org_extreme, outermost=False)
QUERIES["outermost_ancestor"] = partial(_org_extreme, outermost=True)


def _org_navigation(spark: SparkSession, sf_dir: str, way: str, axis: str) -> DataFrame:
    nodes = cut(baselines.with_parents(_org(spark, sf_dir)))
    a, d = _both(nodes, "manager", "employee", "k")
    pairs, _ = (baselines.nav_up if way == "up" else baselines.nav_down)(nodes, a, d, axis)
    a, d = a.select("doc", F.col("s").alias("a_s"), F.col("k").alias("a_k")), d.select("doc", F.col("s").alias("d_s"), F.col("k").alias("d_k"))
    return pairs.join(a, ["doc", "a_s"]).join(d, ["doc", "d_s"]).select("a_k", "d_k")


for _way in ("up", "down"):
    for _axis in ("child", "descendant"):
        QUERIES[f"nav_{_way}_{_axis}"] = partial(_org_navigation, way=_way, axis=_axis)


def _org_theta(spark: SparkSession, sf_dir: str, hint: str) -> DataFrame:
    nodes = _org(spark, sf_dir)
    a, d = _both(stored(nodes.select(*REGION, "tag", "k")) if hint == "nested_loop" else nodes, "manager", "employee", "k")
    pairs = {"ranged": baselines.theta_ranged, "covering": baselines.theta_covering, "nested_loop": baselines.theta_nested_loop}.get(hint, partial(theta_pairs, hint=hint))(a, d)
    return pairs.select("a_k", "d_k")


for _hint in ("merge", "shuffle_hash", "broadcast", "ranged", "covering", "nested_loop"):
    QUERIES[f"theta_{_hint}"] = partial(_org_theta, hint=_hint)


def _org_ids(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """(edges (anc, desc), nodes (tag, k, id)) of managers, departments and employees."""
    edges = relational.org_edges(spark, sf_dir).where("tag <> 'email'")
    name = lambda t, k: F.concat_ws(":", t, k)
    nodes = edges.select("tag", "k", name(F.col("tag"), F.col("k")).alias("id"))
    return edges.where("ptag is not null").select(name(F.col("ptag"), F.col("pk")).alias("anc"), name(F.col("tag"), F.col("k")).alias("desc")), nodes


def _org_closure(spark: SparkSession, sf_dir: str, way: str) -> DataFrame:
    edges, nodes = _org_ids(spark, sf_dir)
    ways = {"loop": baselines.iterated_child_joins, "sql": partial(baselines.recursive_sql, spark), "table": baselines.store_closure}
    closure = ways[way](edges)
    found = baselines.closure_join(closure, nodes.where("tag = 'manager'"), nodes.where("tag = 'employee'"))
    key = lambda c: F.substring_index(c, ":", -1).cast("long")
    return found.select(key("anc").alias("a_k"), key("desc").alias("d_k"))


QUERIES["iterated_child_joins"] = partial(_org_closure, way="loop")
QUERIES["recursive_sql"] = partial(_org_closure, way="sql")
QUERIES["ancestor_table"] = partial(_org_closure, way="table")


@query
def encode_org(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Depth and subtree size of every node, by its codes."""
    return _coded(_org(spark, sf_dir).where("tag <> 'email'"))


def _coded(nodes: DataFrame) -> DataFrame:
    return nodes.select("tag", "k", F.col("level").cast("long").alias("level"), ((F.col("e") - F.col("s") + 1) / 2).cast("long").alias("size"))


@query
def cursor_stack(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Both lists fetched row by row and joined in the driver, the baseline that pulls tuples out of the engine."""
    a, d = _both(_org(spark, sf_dir), "manager", "employee", "k")
    rows = [df.orderBy("doc", "s").select("k") for df in (a, d)]
    keys = [[r["k"] for r in df.toLocalIterator()] for df in rows]
    left, right = baselines.cursor_stack(a, d)
    return spark.createDataFrame([(keys[0][i], keys[1][j]) for i, j in zip(left.tolist(), right.tolist(), strict=True)], "a_k long, d_k long")


@query
def inverted_only(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pairs b//p as starts alone allow them, and as regions have them: starts can't decide nesting."""
    a, d = _both(_html(spark, sf_dir), "b", "p")
    postings = a.select("doc", "s", F.lit("b").alias("word")).union(d.select("doc", "s", F.lit("p")))
    count = lambda df, name: df.agg(F.count(F.lit(1)).alias(name))
    return count(baselines.inverted_only(postings, "b", "p"), "by_starts").join(F.broadcast(count(structural_join(a, d), "by_regions")))  # rows of one number each


@query
def org_list_stats(spark: SparkSession, sf_dir: str) -> DataFrame:
    return measures.tag_counts(_org(spark, sf_dir))


@query
def selectivity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return measures.selectivity(_org(spark, sf_dir), (F.col("tag") == "employee") & (F.col("k") % 10 == 0))


@query
def comparisons(spark: SparkSession, sf_dir: str) -> DataFrame:
    return baselines.comparisons(*_both(_html(spark, sf_dir), "b", "p"))


# -- pages


@query
def encode_html(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _html(spark, sf_dir).select("doc", "tag", "s", "e", "level")


@query
def encode_prepost(spark: SparkSession, sf_dir: str) -> DataFrame:
    return to_prepost(_html(spark, sf_dir)).select("doc", "tag", "pre", "post", "level")


def _html_pairs(spark: SparkSession, sf_dir: str, a: str, d: str, axis: str) -> DataFrame:
    return structural_join(*_both(_html(spark, sf_dir), a, d), axis=axis).select("doc", "a_s", "d_s")


HTML_EDGES = {
    "hs1": ("li", "a", "child"), "hs2": ("li", "a", "descendant"), "hs3": ("b", "p", "child"), "hs4": ("b", "p", "descendant"), "hs5": ("article", "p", "child"),
    "hs6": ("article", "p", "descendant"), "self_p": ("p", "p", "descendant"), "self_b": ("b", "b", "descendant"), "p_b": ("p", "b", "child"), "p_desc_b": ("p", "b", "descendant"), "p_desc_br": ("p", "br", "descendant"),
}
for _name, _edge in HTML_EDGES.items():
    QUERIES[_name] = partial(_html_pairs, a=_edge[0], d=_edge[1], axis=_edge[2])
QUERIES["stack_desc_html"] = lambda spark, sf_dir: structural_join(*_both(_html(spark, sf_dir), "b", "p"), algorithm="stack_desc").select("doc", "a_s", "d_s")
QUERIES["stack_anc_html"] = lambda spark, sf_dir: structural_join(*_both(_html(spark, sf_dir), "b", "p"), algorithm="stack_anc", order="ancestor").select("doc", "a_s", "d_s")

PATTERNS = {
    "hc1": "article/p/b", "hc2": "article//p/b", "twig_branch": "article[h1]//b", "twig_nested": "nav[ul//a]//li", "twig_class": "body/div[@class='ad']", "twig_href": "li/a[@href='/The']", "wildcard": "body/*/p",
}


def _html_pattern(spark: SparkSession, sf_dir: str, pattern: str) -> DataFrame:
    return match(_html(spark, sf_dir), pattern)


for _name, _pattern in PATTERNS.items():
    QUERIES[_name] = partial(_html_pattern, pattern=_pattern)


def _html_measure(spark: SparkSession, sf_dir: str, measure: str) -> DataFrame:
    a, d = _both(_html(spark, sf_dir), "b", "p")
    return measures.stack_height(a) if measure == "stack_height" else getattr(measures, measure)(a, d)


for _measure in ("inspect_sweep_anc", "inspect_sweep_desc", "stack_height", "held_total"):
    QUERIES[_measure] = partial(_html_measure, measure=_measure)


@query
def html_tag_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return measures.tag_counts(_html(spark, sf_dir))


@query
def html_list_stats(spark: SparkSession, sf_dir: str) -> DataFrame:
    return list_stats(_tag(_html(spark, sf_dir), "p"))


@query
def cube_tags(spark: SparkSession, sf_dir: str) -> DataFrame:
    nodes = _html(spark, sf_dir).select(*REGION, "tag")
    pairs = structural_join(nodes, nodes, axis="child")
    return pairs.cube(F.col("a_tag").alias("tag_a"), F.col("d_tag").alias("tag_d")).agg(F.count(F.lit(1)).alias("n"))


@query
def grouping_sets_tags(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Child edges by upper tag, by lower tag and in all."""
    nodes = _html(spark, sf_dir).select(*REGION, "tag")
    pairs = structural_join(nodes, nodes, axis="child").select(F.col("a_tag").alias("tag_a"), F.col("d_tag").alias("tag_d"))
    return pairs.groupingSets([["tag_a"], ["tag_d"], []], "tag_a", "tag_d").agg(F.count(F.lit(1)).alias("n"))


@query
def subtree_percentiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Nodes of each tag, and the median and 90th percentile of their subtrees' sizes."""
    nodes = _html(spark, sf_dir)
    sized = paths.subtree_sizes(nodes).join(nodes.select("doc", "s", "tag"), ["doc", "s"])
    at = lambda q: F.expr(f"percentile_disc({q}) WITHIN GROUP (ORDER BY n)").cast("long")
    return sized.groupBy("tag").agg(F.count(F.lit(1)).alias("nodes"), at(0.5).alias("median"), at(0.9).alias("p90"))


@query
def subtree_quartiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The quarter of its document that each node is in by subtree size."""
    place = F.ntile(4).over(Window.partitionBy("doc").orderBy("n", "s"))
    return paths.subtree_sizes(_html(spark, sf_dir)).select("doc", "s", place.alias("quarter"))


@query
def topk_subtrees(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The ten largest subtrees below the roots."""
    nodes = _html(spark, sf_dir).where("level > 1")
    return paths.subtree_sizes(nodes).orderBy(F.desc("n"), "doc", "s").limit(10)


@query
def node_paths(spark: SparkSession, sf_dir: str) -> DataFrame:
    return paths.node_paths(_html(spark, sf_dir))


@query
def sibling_ranks(spark: SparkSession, sf_dir: str) -> DataFrame:
    return paths.sibling_ranks(_html(spark, sf_dir))


@query
def near_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return paths.near_pairs(*_both(_html(spark, sf_dir), "li", "li"), 8).select("doc", "a_s", "d_s")


@query
def common_ancestors(spark: SparkSession, sf_dir: str) -> DataFrame:
    nodes = _html(spark, sf_dir)
    return paths.common_ancestors(nodes, _tag(nodes, "h1"), _tag(nodes, "b")).select("doc", "x_s", "y_s", "a_s")


@query
def set_ops(spark: SparkSession, sf_dir: str) -> DataFrame:
    """p nodes with an ancestor b or a child b, but not both."""
    nodes = _html(spark, sf_dir)
    p, b = _tag(nodes, "p"), _tag(nodes, "b")
    under = structural_join(b, p, how="right_semi").select("doc", "s")
    over = structural_join(p, b, axis="child", how="left_semi").select("doc", "s")
    return under.union(over).distinct().exceptAll(under.intersect(over))


# -- texts, conversations and events


@query
def line_word(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Words 'the' under each line of English documents."""
    docs = text.encode_text(table(spark, sf_dir, "documents").where("lang = 'en'"))
    pairs = structural_join(docs["line"], docs["word"].where("text = 'the'"), axis="child")
    return pairs.groupBy("doc", F.col("a_line").cast("long").alias("line")).agg(F.count(F.lit(1)).alias("n"))


@query
def encode_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = text.encode_text(table(spark, sf_dir, "documents"))
    return docs["line"].select("doc", F.col("line").cast("long").alias("line"), "s", "e")


@query
def turn_word(spark: SparkSession, sf_dir: str) -> DataFrame:
    turns = text.encode_turns(table(spark, sf_dir, "conversations"))
    pairs = structural_join(turns["turn"], turns["word"].where("text = 'the'"))
    return pairs.groupBy("doc", F.col("a_turn").alias("turn")).agg(F.count(F.lit(1)).alias("n"))


@query
def good_quality_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Words 'and' in documents labelled good, by document: a document predicate that prunes the lists."""
    good = table(spark, sf_dir, "labels").where("quality = 1").select("doc_id")
    docs = text.encode_text(table(spark, sf_dir, "documents").join(good, "doc_id", "left_semi"))
    return count_descendants(docs["doc"], docs["word"].where("text = 'and'")).select("doc", "n")


@query
def day_event(spark: SparkSession, sf_dir: str) -> DataFrame:
    ev = text.encode_events(table(spark, sf_dir, "events"))
    pairs = structural_join(ev["day"], ev["event"])
    return pairs.select("doc", F.date_format("a_day", "yyyy-MM-dd").alias("day"), F.col("d_event_id").alias("event_id"))


@query
def hour_event(spark: SparkSession, sf_dir: str) -> DataFrame:
    ev = text.encode_events(table(spark, sf_dir, "events"))
    pairs = structural_join(ev["hour"], ev["event"], axis="child")
    return pairs.groupBy("doc", F.date_format("a_hour", "yyyy-MM-dd HH").alias("hour")).agg(F.count(F.lit(1)).alias("n"))


@query
def session_session(spark: SparkSession, sf_dir: str) -> DataFrame:
    ev = text.encode_sessions(table(spark, sf_dir, "events"))
    pairs = structural_join(ev["outer"], ev["inner"], axis="child")
    return pairs.select("doc", F.col("a_outer").alias("outer_no"), F.col("d_inner").alias("inner_no"))


# -- worst cases and counters


def _worst(spark: SparkSession, sf_dir: str, shape: str, n: int) -> DataFrame:
    """Pairs on both axes and the work of both sweeps, over documents of n parts each."""
    a, d = map(stored, (synthetic.chain if shape == "chain" else synthetic.star)(table(spark, sf_dir, "part"), "p_partkey", n))
    count = lambda df, name: df.agg(F.count(F.lit(1)).alias(name))
    out = count(structural_join(a, d, algorithm="stack_desc"), "ad_pairs")
    for df in (
        count(structural_join(a, d, axis="child"), "pc_pairs"),
        measures.inspect_sweep_anc(a, d).withColumnRenamed("n", "sweep_anc"), measures.inspect_sweep_desc(a, d).withColumnRenamed("n", "sweep_desc"),
        measures.stack_height(a).withColumnRenamed("n", "height"), measures.held_total(a, d).withColumnRenamed("n", "held"),
    ):
        out = out.join(F.broadcast(df))  # rows of one number each
    return out


for _n in (10, 100, 1000):
    QUERIES[f"worst_chain_{_n}"] = partial(_worst, shape="chain", n=_n)
    QUERIES[f"worst_star_{_n}"] = partial(_worst, shape="star", n=_n)


def _counters(spark: SparkSession, sf_dir: str, algorithm: str, axis: str, **options) -> DataFrame:
    a, d = _both(_html(spark, sf_dir), "b", "p")
    rows = kernel_pairs(a, d, algorithm, axis, slices=1, metrics=True, **options).where("measure <> 'first_output'")
    peak = F.col("measure").isin("height", "held_peak")
    return rows.groupBy("measure").agg(F.when(F.first(peak), F.max("value")).otherwise(F.sum("value")).alias("value"))


@query
def first_output(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows of a document read before its first pair leaves, the most over all documents: the stacks, and the one that blocks."""
    a, d = _both(_html(spark, sf_dir), "b", "p")
    out = None
    for name, algorithm, options in (("stack_desc", "stack_desc", {}), ("stack_anc", "stack_anc", {}), ("stack_anc_lazy", "stack_anc", {"eager_bottom": False})):
        rows = kernel_pairs(a, d, algorithm, "descendant", slices=1, metrics=True, **options).where("measure = 'first_output'")
        one = rows.agg(F.max("value").alias("rows")).select(F.lit(name).alias("algorithm"), "rows")
        out = one if out is None else out.union(one)
    return out


for _algorithm in ("sweep_anc", "sweep_desc", "stack_desc", "stack_anc"):
    for _axis, _short in (("descendant", "ad"), ("child", "pc")):
        QUERIES[f"counters_{_algorithm}_{_short}"] = partial(_counters, algorithm=_algorithm, axis=_axis)


QUERIES["counters_sweep_anc_lookahead"] = partial(_counters, algorithm="sweep_anc", axis="descendant", lookahead=True)
QUERIES["counters_stack_anc_lazy"] = partial(_counters, algorithm="stack_anc", axis="descendant", eager_bottom=False)


@query
def postings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The inverted index of the texts, as occurrences by word and document."""
    words = text.encode_text(table(spark, sf_dir, "documents"))["word"]
    return text.postings(words).groupBy("word", "doc").agg(F.count(F.lit(1)).alias("n"), F.min("s").alias("first"))


@query
def gen_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Department pairs of forests of several fanouts and root shares."""
    out = None
    for fanout, share in oracle.SHAPES:
        nodes = relational.org_forest(spark, sf_dir, fanout, share)
        n = count_descendants(*_both(nodes, "manager", "department")).agg(F.sum("n").cast("long").alias("n"))
        one = n.select(F.lit(fanout).cast("long").alias("fanout"), F.lit(share).alias("root_share"), "n")
        out = one if out is None else out.union(one)
    return out


@query
def edges_forest(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same forest from its parent edges alone, one join a level: levels and subtree sizes of managers and departments."""
    edges = relational.org_edges(spark, sf_dir).where("tag in ('manager', 'department')")
    code = lambda t, k: F.when(t == "department", k + (1 << 40)).otherwise(k)
    ids = edges.select("tag", "k", code(F.col("tag"), F.col("k")).alias("id"), F.when(F.col("ptag").isNotNull(), code(F.col("ptag"), F.col("pk"))).alias("parent"))
    return _coded(relational.encode_edges(ids, "id"))


@query
def value_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Links of list items in two pages that point to one target: structure first, then a join by value of each page's targets."""
    nodes = _html(spark, sf_dir)
    links = nodes.where("tag = 'a'").select(*REGION, F.element_at("attrs", "href").alias("href"))
    inside = structural_join(_tag(nodes, "li"), links, how="right_semi").groupBy("href", "doc").agg(F.count(F.lit(1)).alias("n"))
    other = inside.select(F.col("href").alias("_href"), F.col("doc").alias("doc_b"), F.col("n").alias("_n"))
    both = inside.join(other, (F.col("href") == F.col("_href")) & (F.col("doc") < F.col("doc_b")))
    return both.select("href", F.col("doc").alias("doc_a"), "doc_b", (F.col("n") * F.col("_n")).alias("n"))


def _visited(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Nodes that navigation visits in either direction, for a child edge and a descendant edge."""
    nodes = cut(baselines.with_parents(_org(spark, sf_dir)))
    rows = []
    for axis in ("child", "descendant"):
        a, d = _both(nodes, "employee", "email")
        rows += [(axis, way, f(nodes, a, d, axis)[1]) for way, f in (("up", baselines.nav_up), ("down", baselines.nav_down))]
    return spark.createDataFrame(rows, "axis string, way string, visited long")


QUERIES["nodes_visited"] = _visited


@query
def stream_day_event(spark: SparkSession, sf_dir: str) -> DataFrame:
    """day//event over a file stream of region rows; equal to the batch join."""
    from .storage import shared_path

    ev = text.encode_events(table(spark, sf_dir, "events"))
    rows = ev["day"].select(*REGION, F.lit(1).alias("role")).union(ev["event"].select(*REGION, F.lit(0).alias("role")))
    path = shared_path(spark, "regions")
    rows.write.parquet(path)
    stream = spark.readStream.schema(rows.schema).parquet(path)
    return streaming.run_once(streaming.stream_pairs(stream), "pairs").select("doc", "a_s", "d_s")


ORACLE_SQL = oracle.build(ORG_EDGES, HTML_EDGES, PATTERNS)
