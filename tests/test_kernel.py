"""The in-task kernel against worked examples and plain relabelling."""

import itertools

import numpy as np
import pytest
from hypothesis import given, settings, strategies as st

from rootweave.operators.kernel import FINALS, JUMPS, STARTS, Scalar, contract
from tests.fixtures import GRAPHS, brute

CHAIN = [0, 0, 1, 2, 3, 4]


@pytest.mark.parametrize(
    ("jump", "after", "writes"),
    [("skip", [0, 0, 0, 1, 2, 3], 4), ("full", [0, 0, 0, 0, 0, 0], 4), ("single", [0, 0, 1, 2, 3, 0], 1), ("none", CHAIN, 0), ("alternate", [0, 0, 1, 1, 3, 3], 2)],
)
def test_a_walk_shortens_as_its_variant_says(jump, after, writes):
    k = Scalar(jump=jump)
    k.p = list(CHAIN)
    assert k.find(5) == 0
    assert (k.p, k.writes) == (after, writes)
    assert k.longest == 5


def test_start_values():
    # ids 1,2,4,5,7,8,9 as 0..6: the list of 7 is [9, 5, 2]; edges in that order
    ids = [1, 2, 4, 5, 7, 8, 9]
    at = {v: i for i, v in enumerate(ids)}
    edges = [(at[7], at[9]), (at[5], at[7]), (at[2], at[7]), (at[1], at[4]), (at[1], at[8])]
    got = {}
    for start in STARTS:
        k = Scalar(start=start)
        k.find = lambda v, jump=None, k=k: 0  # only the start values count here
        k.add(len(ids), [a for a, _ in edges], [b for _, b in edges])
        got[start] = (ids[k.p[at[7]]], ids[k.p[at[1]]])
    assert got == {"own_id": (7, 1), "smallest": (2, 1), "first_smaller": (5, 1)}


def labels_of(kernel, n, edges):
    canon = sorted({(min(e), max(e)) for e in edges if e[0] != e[1]}, key=lambda e: (e[1], e[0]))
    kernel.add(n, [a for a, _ in canon], [b for _, b in canon])
    return kernel.flatten()


@settings(max_examples=60, deadline=None)
@given(st.integers(1, 30), st.data())
def test_all_variants_agree(n, data):
    edges = data.draw(st.lists(st.tuples(st.integers(0, n - 1), st.integers(0, n - 1)), max_size=50))
    want = brute(range(n), edges)
    for start, jump, final in itertools.product(STARTS, JUMPS, FINALS):
        k = Scalar(start, jump, final)
        assert labels_of(k, n, edges) == [want[v] for v in range(n)]
        assert k.links == n - len(set(want.values()))


@pytest.mark.parametrize("name", [g for g in GRAPHS if g != "empty"])
def test_contract(name):
    vertices, edges = GRAPHS[name]
    edges = [e for e in edges if e[0] != e[1]]
    ids, root = contract(np.array([min(e) for e in edges], np.int64), np.array([max(e) for e in edges], np.int64))
    want = brute(vertices, edges)
    assert dict(zip(ids.tolist(), root.tolist(), strict=True)) == {v: want[v] for e in edges for v in e}


@settings(max_examples=60, deadline=None)
@given(st.integers(1, 40), st.sampled_from([1, 10**6]), st.data())
def test_all_array_variants_agree(n, step, data):
    """Ids close together and far apart; repeats stay."""
    edges = data.draw(st.lists(st.tuples(st.integers(0, n - 1), st.integers(0, n - 1)), min_size=1, max_size=60))
    edges = [(min(e) * step, max(e) * step) for e in edges if e[0] != e[1]]
    want = brute([], edges)
    lo, hi = (np.array([e[i] for e in edges], np.int64) for i in (0, 1))
    for start, jump, final in itertools.product(STARTS, ("full", "single", "none", "skip"), FINALS):
        ids, root = contract(lo, hi, start, jump, final)
        assert dict(zip(ids.tolist(), root.tolist(), strict=True)) == want


def test_long_paths_take_few_rounds():
    n = 200_000
    for lo in (np.arange(n), np.arange(n)[::-1]):
        ids, root = contract(lo, lo + 1)
        assert len(ids) == n + 1 and not root.any()


def test_unknown_variants_are_refused():
    with pytest.raises(ValueError, match="no such variant"):
        Scalar(jump="sideways")
