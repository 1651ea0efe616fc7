"""What must hold at any size: slices found by a join, no limits on rows, worst cases on rows of a table."""

import numpy as np
from pyspark.sql import functions as F

from treejoin.llm.components import smallest_reachable
from treejoin.llm.jaccard import signatures
from treejoin.operators import baselines, slicing
from treejoin.sources import synthetic

DDL = "doc long, s long, e long, level int"


def test_rows_find_their_slice_by_a_join(spark):
    """No row meets the list of all cuts, and ancestors reach each slice between their ends, of which some hold no end."""
    rows = [(1, i, i, 3) for i in range(10, 4010)] + [(2, 5, 5, 3)]
    d = spark.createDataFrame(rows, DDL)
    a = spark.createDataFrame([(1, 1, 9000, 1), (1, 3000, 3500, 2), (2, 1, 9, 1)], DDL)
    left, right = slicing.assign(a, d, slicing.cuts(a, d, None, 16))
    for df in (left, right):
        assert "lambda" not in df._jdf.queryExecution().optimizedPlan().toString()
    sizes = {r["slice"]: r["count"] for r in right.where("doc = 1").groupBy("slice").count().collect()}
    assert len(sizes) > 200 and max(sizes.values()) <= 20 and sorted(sizes) == list(range(len(sizes)))
    assert [r["slice"] for r in right.where("doc = 2").collect()] == [0]
    under = left.selectExpr("doc", "s as a_s", "e as a_e", "slice").join(right.select("doc", "slice", "s"), ["doc", "slice"])
    n = {(r["doc"], r["a_s"]): r["n"] for r in under.where("a_s < s and s < a_e").groupBy("doc", "a_s").agg(F.count(F.lit(1)).alias("n")).collect()}
    assert n == {(1, 1): 4000, (1, 3000): 499, (2, 1): 1}


def test_recursion_has_no_row_limit(spark):
    edges = spark.createDataFrame([(str(i), str(i + 1)) for i in range(30)], "anc string, desc string")
    limit = "spark.sql.cteRecursionRowLimit"
    spark.conf.set(limit, "100")
    try:
        assert baselines.recursive_sql(spark, edges).distinct().count() == 30 * 31 // 2
        assert spark.conf.get(limit) == "100"
    finally:
        spark.conf.unset(limit)


def test_nested_loop_takes_lists_of_any_size(spark):
    """50,000 documents of one ancestor and one descendant, 2.5 x 10^9 pairs of rows, and one document of many blocks."""
    rows = lambda s, e, level: spark.range(50_000).selectExpr("id as doc", f"{s}L as s", f"{e}L as e", f"{level} as level")
    long = spark.range(3_000).selectExpr("7L as doc", "10 + id as s", "10 + id as e", "2 as level")
    pairs = baselines.theta_nested_loop(rows(1, 9000, 1), rows(2, 2, 2).union(long))
    assert pairs.columns == ["doc", "a_s", "a_e", "a_level", "d_s", "d_e", "d_level"]
    assert pairs.distinct().count() == pairs.count() == 53_000


def test_worst_cases_are_rows_of_a_table(spark):
    """Documents of n keys, the last one shorter, keys with gaps: chains and stars as in the closed forms."""
    rows = spark.createDataFrame([(k,) for k in (0, 1, 3, 4, 5, 6, 7)], "p long")
    a, d = synthetic.chain(rows, "p", 4)
    nodes = lambda df: sorted(map(tuple, df.collect()))
    assert nodes(a.where("doc = 0")) == [(0, 1, 12, 1), (0, 3, 10, 2), (0, 5, 8, 3)] and a.where("doc = 1").count() == 4
    assert nodes(d.where("doc = 0")) == [(0, 2, 2, 2), (0, 4, 4, 3), (0, 6, 6, 4), (0, 7, 7, 4), (0, 9, 9, 3), (0, 11, 11, 2)]
    a, d = synthetic.star(rows, "p", 4)
    assert nodes(a.where("doc = 0")) == [(0, 1, 11, 1), (0, 2, 4, 2), (0, 5, 7, 2), (0, 8, 10, 2)]
    assert nodes(d.where("doc = 0")) == [(0, 3, 3, 3), (0, 6, 6, 3), (0, 9, 9, 3)]


def test_components_of_a_task():
    rng = np.random.default_rng(3)
    for size in (0, 1, 5, 40):
        for _ in range(20):
            a, b = rng.integers(-20, 40, size), rng.integers(-20, 40, size)
            label = {x: x for x in [*a.tolist(), *b.tolist()]}
            for _ in range(size):
                for x, y in zip(a.tolist(), b.tolist(), strict=True):
                    label[x] = label[y] = min(label[x], label[y])
            node, component = smallest_reachable(a, b)
            assert dict(zip(node.tolist(), component.tolist(), strict=True)) == label


def test_signatures_do_not_grow_with_the_fill_of_the_table():
    """A set of 100 rare tokens has 11 signatures, whether its cells count one occurrence or a few."""
    flat, at = np.sort(np.random.default_rng(4).integers(0, 2**63, 300).astype(np.uint64)).reshape(1, -1)[0], np.array([0, 100, 200, 300])
    for seen in (1, 2, 8):
        sig, row = signatures(flat, at, np.full(1 << 18, seen, np.uint8), 90)
        assert np.bincount(row).tolist() == [11, 11, 11] and (sig & np.uint64(1)).all()
