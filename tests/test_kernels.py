"""The four kernels against brute force on random trees, order included, and the closed forms of the worst cases."""

from collections import Counter

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from treejoin.operators.kernels import KERNELS, Regions, stack_anc, stack_desc, sweep_anc, sweep_desc


def random_tree(rng, n, docs=2):
    """(doc, s, e, level) rows of random trees, and flags for leaves that are texts."""
    rows = []
    for doc in range(docs):
        children = {0: []}
        for i in range(1, n):
            children.setdefault(int(rng.integers(0, i)), []).append(i)
            children.setdefault(i, [])
        pos = 0

        def walk(node, level):
            nonlocal pos
            pos += 1
            s = pos
            if not children[node] and rng.random() < 0.5:
                rows.append((doc, s, s, level))
                return
            at = len(rows)
            rows.append(None)
            for c in children[node]:
                walk(c, level + 1)
            pos += 1
            rows[at] = (doc, s, pos, level)

        walk(0, 1)
    return rows


def lists(rows):
    return Regions(*np.array(sorted(rows), np.int64).reshape(-1, 4).T)


def brute(a, d, child):
    out = []
    for i in range(len(a)):
        for j in range(len(d)):
            if a.doc[i] == d.doc[j] and a.s[i] < d.s[j] and d.e[j] < a.e[i] and (not child or d.level[j] == a.level[i] + 1):
                out.append((i, j))
    return out


@settings(max_examples=150, deadline=None)
@given(st.integers(0, 10**6), st.booleans(), st.booleans())
def test_kernels_equal_brute_force_in_order(seed, child, overlap):
    rng = np.random.default_rng(seed)
    rows = random_tree(rng, int(rng.integers(1, 25)))
    pick = [r for r in rows if r[1] < r[2] and rng.random() < 0.6]
    rest = [r for r in rows if (overlap or r not in pick) and rng.random() < 0.7]
    a, d = lists(pick), lists(rest)
    want = brute(a, d, child)
    by_anc = want
    by_desc = sorted(want, key=lambda p: (p[1], p[0]))
    for name, kernel in KERNELS.items():
        left, right = kernel(a, d, child)
        got = list(zip(left.tolist(), right.tolist(), strict=True))
        assert got == (by_anc if name.endswith("anc") else by_desc), name
    left, right = stack_anc(a, d, child, eager_bottom=False)
    assert list(zip(left.tolist(), right.tolist(), strict=True)) == by_anc
    left, right = sweep_anc(a, d, child, lookahead=True)
    assert list(zip(left.tolist(), right.tolist(), strict=True)) == by_anc


def test_repeated_rows_are_a_bag():
    a = Regions(*np.array([[0, 1, 6, 1], [0, 2, 5, 2], [0, 2, 5, 2]]).T)
    d = Regions(*np.array([[0, 3, 3, 3], [0, 3, 3, 3]]).T)
    for name, kernel in KERNELS.items():
        assert len(kernel(a, d, False)[0]) == 6, name
        assert len(kernel(a, d, True)[0]) == 4, name


def chain(n):
    a = [(1, 2 * i - 1, 4 * n + 2 - 2 * i, i) for i in range(1, n + 1)]
    d = [(1, 2 * k, 2 * k, k + 1) for k in range(1, n + 1)] + [(1, 2 * k - 1, 2 * k - 1, 2 * n + 2 - k) for k in range(n + 1, 2 * n + 1)]
    return lists(a), lists(d)


def star(n):
    a = [(1, 1, 3 * n + 2, 1)] + [(1, 3 * i - 1, 3 * i + 1, 2) for i in range(1, n + 1)]
    return lists(a), lists([(1, 3 * i, 3 * i, 3) for i in range(1, n + 1)])


@pytest.mark.parametrize("n", [10, 100])
def test_worst_cases(n):
    for (a, d), ad, pc, up, down, height, peak_ad, peak_pc in (
        (chain(n), n * (n + 1), 2 * n, n * (n + 1), n * (3 * n + 1) // 2, n, n * (n - 1), 2 * n - 2),
        (star(n), 2 * n, n, 2 * n, n * (n + 3) // 2, 2, n, n),
    ):
        for child, want, peak in ((False, ad, peak_ad), (True, pc, peak_pc)):
            c = Counter()
            assert len(sweep_anc(a, d, child, count=c)[0]) == want and c["inspected"] == up
            c = Counter()
            assert len(sweep_desc(a, d, child, count=c)[0]) == want and c["inspected"] == down
            c = Counter()
            assert len(stack_desc(a, d, child, count=c)[0]) == want and c["height"] == height
            assert c["steps"] <= 4 * (len(a) + len(d) + want)
            c = Counter()
            assert len(stack_anc(a, d, child, count=c)[0]) == want and c["held_peak"] == peak


def test_chain_pairs_in_order():
    n = 5
    a, d = chain(n)
    left, right = stack_desc(a, d, True)
    assert right.tolist() == list(range(2 * n)) and left.tolist() == [*range(n), *reversed(range(n))]


def test_steps_stay_linear():
    ratio = []
    for n in (10, 100, 1000):
        a, d = chain(n)
        c = Counter()
        out = len(stack_desc(a, d, False, count=c)[0])
        ratio.append(c["steps"] / (len(a) + len(d) + out))
    assert max(ratio) < 2


def test_empty_lists():
    none = Regions(*np.zeros((4, 0), np.int64))
    some, _ = chain(3)
    for kernel in KERNELS.values():
        for a, d in ((none, some), (some, none), (none, none)):
            assert len(kernel(a, d, False)[0]) == 0
