"""The four list-merging joins on arrays of one task, for both axes, with counters. No Spark here.

Both lists are ordered by (doc, s). Each kernel returns index pairs (into A, into D) in its output order:
sweep_anc and stack_anc by ancestor, sweep_desc and stack_desc by descendant.
"""

from __future__ import annotations

from collections import Counter
from dataclasses import dataclass

import numpy as np


@dataclass
class Regions:
    doc: np.ndarray
    s: np.ndarray
    e: np.ndarray
    level: np.ndarray

    def __len__(self) -> int:
        return len(self.doc)

    def lists(self) -> tuple[list, list, list, list]:
        return self.doc.tolist(), self.s.tolist(), self.e.tolist(), self.level.tolist()


def _ranges(doc_a: np.ndarray, doc_d: np.ndarray):
    """(a0, a1, d0, d1) of each document that has rows in both lists."""
    docs = np.intersect1d(doc_a, doc_d)
    bounds = (np.searchsorted(x, docs, side).tolist() for x in (doc_a, doc_d) for side in ("left", "right"))
    return zip(*bounds, strict=True)


def sweep_anc(a: Regions, d: Regions, child: bool = False, lookahead: bool = False, count: Counter | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Outer A, inner scans of D from where the outer node starts to where it ends.

    lookahead: nodes that don't nest share one pass over D, as the next scan starts behind this one's end.
    """
    left, right = [], []
    inspected = spooled = rereads = 0
    for a0, a1, d0, d1 in _ranges(a.doc, d.doc):
        starts = d.s[d0:d1]
        lo = np.searchsorted(starts, a.s[a0:a1], "left")
        hi = np.searchsorted(starts, a.e[a0:a1], "left")
        reach = 0
        for i in range(a1 - a0):
            x, y = int(lo[i]), int(hi[i])
            inspected += y - x
            rereads += max(0, min(y, reach) - x)
            spooled += 0 if lookahead and (i + 1 == a1 - a0 or lo[i + 1] >= y) else y - x
            reach = max(reach, y)
            if x < y:
                seg = slice(d0 + x, d0 + y)
                ok = (d.s[seg] > a.s[a0 + i]) & (d.e[seg] < a.e[a0 + i])
                if child:
                    ok &= d.level[seg] == a.level[a0 + i] + 1
                hit = np.flatnonzero(ok) + d0 + x
                left.append(np.full(len(hit), a0 + i))
                right.append(hit)
    if count is not None:
        count.update(inspected=inspected, spooled=spooled, rereads=rereads)
    return _joined(left), _joined(right)


def sweep_desc(a: Regions, d: Regions, child: bool = False, count: Counter | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Outer D, inner scans of A from the first node that isn't over before the outer one starts."""
    left, right = [], []
    inspected = spooled = 0
    for a0, a1, d0, d1 in _ranges(a.doc, d.doc):
        ends = a.e[a0:a1]
        mark = 0  # A before it ended before this d, and so before all later d
        for j in range(d0, d1):
            ds, de = d.s[j], d.e[j]
            while mark < a1 - a0 and ends[mark] < ds:
                mark += 1
            top = int(np.searchsorted(a.s[a0:a1], ds, "left"))
            if mark < top:
                seg = slice(a0 + mark, a0 + top)
                inspected += top - mark
                spooled += top - mark
                ok = a.e[seg] > de
                if child:
                    ok &= a.level[seg] + 1 == d.level[j]
                hit = np.flatnonzero(ok) + a0 + mark
                left.append(hit)
                right.append(np.full(len(hit), j))
    if count is not None:
        count.update(inspected=inspected, spooled=spooled)
    return _joined(left), _joined(right)


def stack_desc(a: Regions, d: Regions, child: bool = False, count: Counter | None = None) -> tuple[np.ndarray, np.ndarray]:
    """One pass over both lists with the chain of open ancestors; a descendant meets all of them, or the innermost."""
    left: list[int] = []
    right: list[int] = []
    steps = height = first = 0
    _, as_, ae, al = a.lists()
    _, ds, de, dl = d.lists()
    for a0, a1, d0, d1 in _ranges(a.doc, d.doc):
        open_: list[int] = []
        i, before, first_at = a0, len(left), 0
        for j in range(d0, d1):
            pos = ds[j]
            while i < a1 and as_[i] < pos:
                while open_ and ae[open_[-1]] < as_[i]:
                    open_.pop()
                    steps += 1
                open_.append(i)
                steps += 1
                height = max(height, len(open_))
                i += 1
            while open_ and ae[open_[-1]] < pos:
                open_.pop()
                steps += 1
            steps += 1
            if open_:
                if child:
                    k = len(open_) - 1
                    while k >= 0 and as_[open_[k]] == as_[open_[-1]]:  # rows that repeat are one node
                        if al[open_[k]] + 1 == dl[j] and ae[open_[k]] > de[j]:
                            left.append(open_[k])
                            right.append(j)
                        k -= 1
                else:
                    left += open_
                    right += [j] * len(open_)
                    steps += len(open_)
            if not first_at and len(left) > before:
                first_at = i - a0 + j - d0 + 1
        first = max(first, first_at)
    if count is not None:
        count.update(steps=steps)
        count["height"] = max(count["height"], height)
        count["first_output"] = max(count["first_output"], first)
    return np.array(left, np.int64), np.array(right, np.int64)


class _Chain:
    """A list of pair runs that is appended to another by reference."""

    __slots__ = ("runs", "size")

    def __init__(self):
        self.runs: list = []
        self.size = 0

    def add(self, i: int, j: int) -> None:
        if self.runs and type(self.runs[-1]) is tuple and self.runs[-1][0] == i:
            self.runs[-1][1].append(j)
        else:
            self.runs.append((i, [j]))
        self.size += 1

    def take(self, other: _Chain) -> None:
        if other.size:
            self.runs.append(other)
            self.size += other.size

    def pairs(self):
        todo = [iter(self.runs)]
        while todo:
            run = next(todo[-1], None)
            if run is None:
                todo.pop()
            elif type(run) is tuple:
                for j in run[1]:
                    yield run[0], j
            else:
                todo.append(iter(run.runs))


def stack_anc(a: Regions, d: Regions, child: bool = False, eager_bottom: bool = True, count: Counter | None = None) -> tuple[np.ndarray, np.ndarray]:
    """The same pass ordered by ancestor: pairs of inner nodes wait until the outermost open node closes.

    eager_bottom: the outermost node's own pairs leave at once.
    """
    left: list[int] = []
    right: list[int] = []
    held = peak = total = steps = first = 0
    _, as_, ae, al = a.lists()
    _, ds, de, dl = d.lists()
    for a0, a1, d0, d1 in _ranges(a.doc, d.doc):
        open_: list[tuple[int, _Chain, _Chain]] = []
        seen, before, first_at = 0, len(left), 0

        def close() -> None:
            nonlocal held, first_at
            i, own, passed = open_.pop()
            own.take(passed)
            if open_:
                open_[-1][2].take(own)
            else:
                held -= own.size
                for x, y in own.pairs():
                    left.append(x)
                    right.append(y)
                if not first_at and len(left) > before:
                    first_at = seen

        i = a0
        for j in range(d0, d1):
            pos = ds[j]
            while i < a1 and as_[i] < pos:
                while open_ and ae[open_[-1][0]] < as_[i]:
                    close()
                    steps += 1
                open_.append((i, _Chain(), _Chain()))
                steps += 1
                seen += 1
                i += 1
            while open_ and ae[open_[-1][0]] < pos:
                close()
                steps += 1
            steps += 1
            seen += 1
            low = len(open_) - 1 if child else 0
            while child and low > 0 and as_[open_[low - 1][0]] == as_[open_[-1][0]]:
                low -= 1  # rows that repeat are one node
            for depth in range(max(low, 0), len(open_)):
                x = open_[depth][0]
                if ae[x] <= de[j] or child and al[x] + 1 != dl[j]:
                    continue
                steps += 1
                if depth == 0 and eager_bottom:
                    left.append(x)
                    right.append(j)
                else:
                    open_[depth][1].add(x, j)
                    held += 1
                    total += 1
                    peak = max(peak, held)
                if not first_at and len(left) > before:
                    first_at = seen
        while open_:
            close()
            steps += 1
        first = max(first, first_at)
    if count is not None:
        count.update(steps=steps, held_total=total)
        count["held_peak"] = max(count["held_peak"], peak)
        count["first_output"] = max(count["first_output"], first)
    return np.array(left, np.int64), np.array(right, np.int64)


def _joined(parts: list[np.ndarray]) -> np.ndarray:
    return np.concatenate(parts).astype(np.int64) if parts else np.zeros(0, np.int64)


KERNELS = {"sweep_anc": sweep_anc, "sweep_desc": sweep_desc, "stack_desc": stack_desc, "stack_anc": stack_anc}
