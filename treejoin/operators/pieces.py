"""Sorted batches of a task, cut into pieces that a list-merging kernel can solve alone, so that no document is held whole.

Rows are sorted by (doc, slice, _s); _role 1 marks rows that can hold others, _e is their end.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

OUT_ROWS = 65_536


def group_keys(t: pa.Table | pa.RecordBatch) -> np.ndarray:
    """0, 1, ... by (doc, slice), in row order."""
    change = np.zeros(t.num_rows, bool)
    for c in ("doc", "slice"):
        v = t.column(c).to_numpy()
        change[1:] |= v[1:] != v[:-1]
    return np.cumsum(change)


def _open_before(key: np.ndarray, e: np.ndarray, reach: int) -> tuple[np.ndarray, int]:
    """For each row the furthest end of earlier rows of its group, and that of the last group; reach: of rows before."""
    values, rank = np.unique(np.concatenate([[-1, reach], e]), return_inverse=True)
    shift = np.concatenate([[0, 0], key]) * len(values)  # a later group outranks all earlier ones
    furthest = values[np.maximum.accumulate(rank + shift)[1:] - shift[1:]]
    before = furthest[:-1].copy()
    before[1:][key[1:] != key[:-1]] = -1
    return before, int(furthest[-1])


def pieces(batches: Iterator[pa.RecordBatch], until: str) -> Iterator[pa.Table]:
    """Tables whose matches are complete, in row order.

    until="open": one a batch, with the rows that are still open from earlier batches in front; a row of role 0 is in one
    piece only, so kernels that write by descendant keep a batch and the open chain. until="closed": a piece ends where no
    row is open, as writers by ancestor have to wait for that. until="group": a piece ends with its (doc, slice).
    """
    held: list[pa.Table] = []
    tail, reach = None, -1  # the (doc, slice) of the last row, and the furthest end in it
    for batch in batches:
        if not batch.num_rows:
            continue
        t = pa.Table.from_batches([batch])
        key = group_keys(t)
        ends = lambda i: (t.column("doc")[i].as_py(), t.column("slice")[i].as_py())
        same = tail == ends(0)
        tail = ends(t.num_rows - 1)
        if until == "open":
            if held and same:
                t = pa.concat_tables([*held, t]).combine_chunks()
                key = np.concatenate([np.zeros(t.num_rows - len(key), key.dtype), key])
            yield t
            still = (key == key[-1]) & (t.column("_role").to_numpy() == 1) & (t.column("_e").to_numpy() >= t.column("_s").to_numpy()[-1])
            held = [t.filter(pa.array(still))] if still.any() else []
            continue
        fresh = np.zeros(t.num_rows, bool)
        fresh[1:] = key[1:] != key[:-1]
        if until == "closed":
            e = np.where(t.column("_role").to_numpy() == 1, t.column("_e").to_numpy(), -1)
            before, reach = _open_before(key, e, reach if same else -1)
            fresh |= before < t.column("_s").to_numpy()
        fresh[0] |= not same
        cuts = np.flatnonzero(fresh)
        if not len(cuts):
            held.append(t)
            continue
        whole = [*held, t.slice(0, int(cuts[-1]))]
        if sum(x.num_rows for x in whole):
            yield pa.concat_tables(whole).combine_chunks()
        held = [t.slice(int(cuts[-1]))]
    if held and until != "open":
        yield pa.concat_tables(held).combine_chunks()


def picked(sources: list[tuple[str, pa.Table, str, np.ndarray]]) -> Iterator[pa.RecordBatch]:
    """Columns (name, table, column, row indices) as batches of a bounded number of rows."""
    n = len(sources[0][3])
    for at in range(0, n, OUT_ROWS):
        part = {name: t.column(c).take(pa.array(index[at : at + OUT_ROWS])) for name, t, c, index in sources}
        yield from pa.table(part).combine_chunks().to_batches()
