"""structural_join: one entry for all algorithms, axes, output orders and join kinds."""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import is_child, is_descendant, prefixed, require
from . import dyadic, slicing, window_joins
from .kernels import KERNELS, Regions
from .pieces import group_keys, picked, pieces

ORDERS = {"ancestor": ["doc", "a_s", "d_s"], "descendant": ["doc", "d_s", "a_s"]}


def _schema(anc: DataFrame, desc: DataFrame) -> str:
    part = lambda df, p: ", ".join(f"`{p}{f.name}` {f.dataType.simpleString()}" for f in df.schema if f.name not in ("doc", "slice"))
    return f"doc bigint, {part(anc, 'a_')}, {part(desc, 'd_')}"


def kernel_pairs(anc: DataFrame, desc: DataFrame, algorithm: str, axis: str, slices: int | None = None, metrics: bool = False, **options) -> DataFrame:
    """One of the list-merging kernels: tagged union, one exchange by (doc, slice), local sort, Arrow kernel.

    A task keeps a batch and the open ancestors for kernels that write by descendant, and what lies under one outermost
    ancestor for those that write by ancestor; pairs leave in batches of bounded size.
    metrics: rows (measure, value) of counters over whole documents, one set a task, instead of pairs; options go to the kernel.
    """
    require(anc), require(desc)
    anc = anc.where("s < e")
    if slices is None and slicing.largest(anc, desc) <= slicing.ROWS:
        slices = 1
    a, d = slicing.assign(anc, desc, slicing.cuts(anc, desc, slices))
    a_cols, d_cols = [c for c in anc.columns if c != "doc"], [c for c in desc.columns if c != "doc"]
    types = {("a", c): a.schema[c].dataType for c in a_cols} | {("d", c): d.schema[c].dataType for c in d_cols}
    mine = lambda df, side, role: df.select("doc", "slice", F.col("s").alias("_s"), F.col("e").alias("_e"), F.lit(role).alias("_role"), *[(F.col(c) if side == k else F.lit(None).cast(types[k, c])).alias(f"{k}_{c}") for k, c in types])
    both = mine(a, "a", 1).unionByName(mine(d, "d", 0)).repartition("doc", "slice").sortWithinPartitions("doc", "slice", "_s", "_role")
    kernel, child = KERNELS[algorithm], axis == "child"
    until = "group" if metrics else "open" if algorithm.endswith("_desc") else "closed"

    def solve(t: pa.Table, count: Counter) -> Iterator[pa.RecordBatch]:
        role, key = t.column("_role").to_numpy(), group_keys(t)
        ia, id_ = np.flatnonzero(role == 1), np.flatnonzero(role == 0)
        number = lambda rows, c: t.column(c).take(pa.array(rows)).to_numpy().astype(np.int64)
        ra = Regions(key[ia], *(number(ia, c) for c in ("_s", "_e", "a_level")))
        rd = Regions(key[id_], *(number(id_, c) for c in ("_s", "_e", "d_level")))
        left, right = kernel(ra, rd, child, count=count, **options)
        if not metrics and len(left):
            up, low = ia[left], id_[right]
            yield from picked([("doc", t, "doc", up), *((f"a_{c}", t, f"a_{c}", up) for c in a_cols), *((f"d_{c}", t, f"d_{c}", low) for c in d_cols)])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        count: Counter = Counter()
        for t in pieces(batches, until):
            yield from solve(t, count)
        if metrics:
            yield pa.RecordBatch.from_pydict({"measure": pa.array(list(count), pa.string()), "value": pa.array([int(v) for v in count.values()], pa.int64())})

    return both.mapInArrow(run, "measure string, value bigint" if metrics else _schema(anc, desc))


def theta_pairs(anc: DataFrame, desc: DataFrame, axis: str = "descendant", hint: str | None = None) -> DataFrame:
    """The engine's own join: equality of documents, inequalities as a residual."""
    a, d = prefixed(anc.where("s < e"), "a_"), prefixed(desc, "d_").withColumnRenamed("doc", "_doc")
    test = is_child() if axis == "child" else is_descendant()
    return a.join(d.hint(hint) if hint else d, (F.col("doc") == F.col("_doc")) & test).drop("_doc")


def structural_join(anc: DataFrame, desc: DataFrame, *, axis: str = "descendant", algorithm: str = "auto", order: str = "none", how: str = "inner", slices: int | None = None, slice_rows: int | None = None) -> DataFrame:
    """Pairs (doc, a_*, d_*) of nodes of two region lists, or rows of one list for how = semi/anti.

    algorithm: auto, level_window, dyadic, theta, or a kernel (sweep_anc, sweep_desc, stack_desc, stack_anc).
    order: none, or a total order by ancestor or descendant (range-partitioned sort).
    how: inner, left (all ancestors), right (all descendants), full, left_semi/left_anti (ancestors), right_semi/right_anti.
    slices: for the kernels, how many slices a document is cut into; None counts rows first and cuts giant documents only.
    slice_rows: for windows and existence tests, documents of more rows are cut; auto cuts where its statistics ask for it.
    """
    if axis not in ("child", "descendant"):
        raise ValueError(f"axis {axis!r}")
    require(anc), require(desc)
    if how in ("left_semi", "left_anti"):
        return window_joins.semi_anc(anc, desc, axis, how.endswith("anti"), slice_rows)
    if how in ("right_semi", "right_anti"):
        return window_joins.semi_desc(anc, desc, axis, how.endswith("anti"), slice_rows)
    if algorithm == "auto":
        from ..plans.choose import choose_algorithm

        choice = choose_algorithm(anc, desc, axis, order)
        algorithm, slice_rows = choice.algorithm, slice_rows or choice.slice_rows
    if algorithm == "level_window":
        pairs = window_joins.child_pairs(anc, desc, slice_rows) if axis == "child" else window_joins.descendant_pairs(anc, desc, slice_rows)
    elif algorithm == "dyadic":
        pairs = dyadic.dyadic_pairs(anc, desc)
        pairs = pairs.where(is_child()) if axis == "child" else pairs
    elif algorithm == "theta":
        pairs = theta_pairs(anc, desc, axis)
    elif algorithm in KERNELS:
        pairs = kernel_pairs(anc, desc, algorithm, axis, slices)
    else:
        raise ValueError(f"algorithm {algorithm!r}")
    if how in ("left", "full"):
        alone = prefixed(window_joins.semi_anc(anc, desc, axis, anti=True, slice_rows=slice_rows), "a_")
        pairs = pairs.unionByName(alone, allowMissingColumns=True)
    if how in ("right", "full"):
        alone = prefixed(window_joins.semi_desc(anc, desc, axis, anti=True, slice_rows=slice_rows), "d_")
        pairs = pairs.unionByName(alone, allowMissingColumns=True)
    return pairs.orderBy(*ORDERS[order]) if order in ORDERS else pairs
