"""Kernels and chains on batches of any size: results don't depend on how rows are cut, and little is kept."""

import numpy as np
import pyarrow as pa
import pytest

from test_kernels import random_tree
from treejoin.operators.chains import chain_pairs, solve
from treejoin.operators.kernels import Regions
from treejoin.operators.pieces import OUT_ROWS, group_keys, picked, pieces


def batches(lists, size):
    """Rows of lists (all but the last can hold others), sorted and cut at every `size` rows."""
    rows = sorted((doc, 0, s, int(i + 1 < len(lists)), e, level, i) for i, x in enumerate(lists) for doc, s, e, level in x if s < e or i + 1 == len(lists))
    t = pa.table({c: pa.array([r[k] for r in rows], pa.int64()) for k, c in enumerate(("doc", "slice", "_s", "_role", "_e", "level", "_step"))})
    return t.to_batches(max_chunksize=size)


def chain(lists, axes, strategy, family, size):
    out, most = [], 0
    for t in pieces(iter(batches(lists, size)), "open" if strategy == "D2" else "closed"):
        most = max(most, t.num_rows)
        key, col = group_keys(t), {c: t.column(c).to_numpy() for c in ("doc", "_s", "_e", "level", "_step")}
        at = [np.flatnonzero(col["_step"] == i) for i in range(len(lists))]
        found = solve([Regions(key[x], col["_s"][x], col["_e"][x], col["level"][x]) for x in at], axes, strategy, family)
        out += zip(col["doc"][at[0][found[0]]].tolist(), *(col["_s"][at[i][f]].tolist() for i, f in enumerate(found)), strict=True)
    return sorted(out), most


def want(lists, axes):
    out = [((x[0], x[1]), x) for x in lists[0] if x[1] < x[2]]
    for axis, below in zip(axes, lists[1:], strict=True):
        out = [((*m, y[1]), y) for m, x in out for y in below if y[0] == x[0] and x[1] < y[1] and y[2] < x[2] and (axis == "descendant" or y[3] == x[3] + 1)]
    return sorted(m for m, _ in out)


@pytest.mark.parametrize("axes", [["descendant"], ["child"], ["descendant", "descendant"], ["child", "descendant"], ["descendant", "child", "descendant"]])
def test_batches_of_any_size(axes):
    rng = np.random.default_rng(len(axes))
    for _ in range(4):
        rows = random_tree(rng, 40, docs=4)
        lists = [[r for r in rows if rng.random() < 0.6] for _ in range(len(axes) + 1)]
        expect = want(lists, axes)
        for strategy in ("D2", "A2"):
            for family in ("stack", "sweep"):
                for size in (1, 3, 1000):
                    assert chain(lists, axes, strategy, family, size)[0] == expect, (strategy, family, size)


def test_one_document_is_not_held():
    """A root over many small subtrees: writers by descendant keep a batch and the open chain."""
    root = [(1, 1, 1_000_000, 1)]
    inner = [(1, 10 * i + 2, 10 * i + 9, 2) for i in range(2000)]
    leaves = [(1, 10 * i + 4, 10 * i + 5, 3) for i in range(2000)]
    found, most = chain([root, inner, leaves], ["descendant", "child"], "D2", "stack", 50)
    assert len(found) == 2000 and most <= 52
    found, most = chain([inner, leaves], ["child"], "A2", "stack", 50)
    assert len(found) == 2000 and most <= 52


def test_repeated_rows_and_nothing():
    twice = [(1, 1, 10, 1), (1, 1, 10, 1)]
    leaf = [(1, 4, 5, 2), (1, 4, 5, 2), (2, 1, 1, 1)]
    for strategy in ("D2", "A2"):
        for size in (1, 10):
            assert chain([twice, leaf], ["child"], strategy, "stack", size)[0] == [(1, 1, 4)] * 4
            assert chain([[], leaf], ["child"], strategy, "stack", size)[0] == []
    assert list(pieces(iter([]), "closed")) == [] == list(pieces(iter([]), "open"))


def test_output_comes_in_bounded_batches():
    t = pa.table({"x": pa.array(range(10))})
    out = list(picked([("y", t, "x", np.arange(OUT_ROWS * 2 + 1) % 10)]))
    assert [b.num_rows for b in out] == [OUT_ROWS, OUT_ROWS, 1]


def test_chain_on_spark(spark):
    rng = np.random.default_rng(3)
    rows = random_tree(rng, 60, docs=3)
    lists = [[r for r in rows if rng.random() < 0.6] for _ in range(3)]
    axes = ["descendant", "child"]
    frames = [spark.createDataFrame(x, "doc long, s long, e long, level int") for x in lists]
    for strategy, slices in (("D2", 1), ("A2", 4)):
        df = chain_pairs(frames, axes, strategy, slices=slices)
        assert sorted(tuple(r) for r in df.collect()) == want(lists, axes)
    plan = chain_pairs(frames, axes, "D2")._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange") == 1 and "Join" not in plan
