"""All joins of a path in one task pass: one exchange for the whole chain, later joins only merge."""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import REGION
from . import slicing
from .kernels import KERNELS, Regions
from .pieces import group_keys, picked, pieces


def _stitched(left: tuple[np.ndarray, ...], at: np.ndarray, below: np.ndarray, above: np.ndarray, width: int) -> tuple[np.ndarray, ...]:
    """Tuples `left`, whose column `at` is a row of the shared list, joined with pairs (above, below) on that row.

    Pairs are sorted by nothing in particular; counts by shared row replace a hash table. width: rows of the shared list.
    """
    order = np.argsort(at, kind="stable")
    count = np.bincount(at, minlength=width)
    first = np.cumsum(count) - count
    times = count[above]
    pair = np.repeat(np.arange(len(above)), times)
    offset = np.arange(len(pair)) - np.repeat(np.cumsum(times) - times, times)
    tuple_ = order[first[above[pair]] + offset]
    return *(c[tuple_] for c in left), below[pair]


def solve(lists: list[Regions], axes: list[str], strategy: str, family: str) -> list[np.ndarray]:
    """Row numbers of each list, one array a list, of all matches of a path in one piece."""
    last = len(lists) - 1
    down = strategy == "D2"
    kernel = KERNELS[f"{family}_{'desc' if down else 'anc'}"]
    steps = range(last) if down else range(last - 1, -1, -1)
    found: tuple[np.ndarray, ...] = ()
    for i in steps:
        shared = i if down else i + 1  # the list that the matches so far end in
        alive = np.unique(found[-1]) if found else np.arange(len(lists[shared]))
        mine = Regions(*(x[alive] for x in (lists[shared].doc, lists[shared].s, lists[shared].e, lists[shared].level)))
        a, d = (mine, lists[i + 1]) if down else (lists[i], mine)
        up, low = kernel(a, d, axes[i] == "child")
        if down:
            up = alive[up]
        else:
            low = alive[low]
        near, far = (up, low) if down else (low, up)
        found = _stitched(found, found[-1], far, near, len(lists[shared])) if found else (near, far)
    return list(found) if down else list(found[::-1])


def chain_pairs(lists: list[DataFrame], axes: list[str], strategy: str = "D2", family: str = "stack", slices: int | None = None) -> DataFrame:
    """(doc, n0, n1, ...): starts of the nodes of each match of a path of lists; axes[i] leads from list i to list i + 1.

    D2 joins from the first edge down with kernels that write by descendant, A2 from the last edge up with those that write
    by ancestor. All lists go through one exchange by (doc, slice). Every node but the last of a match contains the last, so
    upper nodes are carried into each slice that they reach into and a match is found once, in its last node's slice.
    """
    upper = reduce(DataFrame.union, [x.where("s < e").select(*REGION, F.lit(i).alias("_step")) for i, x in enumerate(lists[:-1])])
    lower = lists[-1].select(*REGION, F.lit(len(lists) - 1).alias("_step"))
    if slices is None and slicing.largest(upper, lower) <= slicing.ROWS:
        slices = 1
    a, d = slicing.assign(upper, lower, slicing.cuts(upper, lower, slices))
    row = lambda df, role: df.select("doc", "slice", F.col("s").alias("_s"), F.lit(role).alias("_role"), F.col("e").alias("_e"), "level", "_step")
    rows = row(a, 1).union(row(d, 0)).repartition("doc", "slice").sortWithinPartitions("doc", "slice", "_s", "_role")
    until, width = "open" if strategy == "D2" else "closed", len(lists)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in pieces(batches, until):
            key, step = group_keys(t), t.column("_step").to_numpy()
            number = {c: t.column(c).to_numpy().astype(np.int64) for c in ("_s", "_e", "level")}
            at = [np.flatnonzero(step == i) for i in range(width)]
            found = solve([Regions(key[x], number["_s"][x], number["_e"][x], number["level"][x]) for x in at], axes, strategy, family)
            if len(found[0]):
                yield from picked([("doc", t, "doc", at[0][found[0]]), *((f"n{i}", t, "_s", at[i][f]) for i, f in enumerate(found))])

    return rows.mapInArrow(run, "doc bigint, " + ", ".join(f"n{i} bigint" for i in range(len(lists))))
