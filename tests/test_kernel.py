import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from paretofold.functions.relation import beaten, block_dominates, block_strictly_dominates
from paretofold.operators.kernel import DominanceIndex, Scan, kway_merge
from paretofold.plans.baselines import brute_force

points = st.lists(st.tuples(*[st.integers(0, 4)] * 3), min_size=1, max_size=80).map(lambda x: np.array(x, dtype=float))


def test_truth_tables():
    a, b = np.array([[1.0, 2.0]]), np.array([[1.0, 2.0], [1.0, 3.0], [2.0, 3.0], [0.0, 9.0]])
    assert block_dominates(a, b).tolist() == [[False, True, True, False]]
    assert block_strictly_dominates(a, b).tolist() == [[False, False, True, False]]
    assert block_dominates(np.array([[-1.0, 0.0]]), np.array([[-1.0, -0.0]])).tolist() == [[False]]


@settings(max_examples=60, deadline=None)
@given(points, st.sampled_from(["front", "core"]), st.sampled_from(["floor_key", "sum"]), st.sampled_from(["scan", "blocks", "rtree"]))
def test_scan_equals_brute_force_over_batches(v, relation, order, index):
    keys, reach = v.min(axis=1), v.max(axis=1)
    scan, kept = Scan(3, relation, order=order, index=index), np.zeros(0, dtype=int)
    for at in range(0, len(v), 17):
        new, stay = scan.take(v[at : at + 17], keys[at : at + 17], reach[at : at + 17])
        kept = np.concatenate((kept[stay], at + new))
    assert sorted(kept.tolist()) == brute_force(v, relation == "core").tolist()


@settings(max_examples=40, deadline=None)
@given(points, st.integers(1, 5))
def test_kway_merge_equals_brute_force(v, n):
    fronts = [part[brute_force(part)] for part in np.array_split(v, n) if len(part)]
    lists = [f[np.argsort(f.min(axis=1), kind="stable")] for f in fronts]
    window, read = kway_merge(lists, [x.min(axis=1) for x in lists], [x.max(axis=1) for x in lists])
    assert sorted(map(tuple, (lists[i][at] for i, at in window))) == sorted(map(tuple, v[brute_force(v)]))
    assert read <= sum(map(len, lists))


def test_a_row_whose_key_equals_the_cutoff_stays():
    v = np.array([[1.0, 5.0], [1.0, 7.0], [2.0, 2.0]])  # query on the first dimension alone
    scan = Scan(1, cutoff=1.0)
    kept, _ = scan.take(v[:, :1], v.min(axis=1), v[:, 0])
    assert kept.tolist() == [0, 1]


@pytest.mark.parametrize("kind", ["scan", "blocks", "rtree"])
@pytest.mark.parametrize("strict", [False, True])
def test_index_kinds_agree(kind, strict):
    v = np.random.default_rng(0).integers(0, 9, (900, 4)).astype(float)
    index = DominanceIndex(4, kind, strict)
    index.add(v[:500])
    index.add(v[500:600])
    assert (index.beaten(v[600:]) == beaten(v[600:], v[:600], strict)).all()


def row_by_row(v, keys, reach, relation):
    """The published scan: rows in key order, a stop above the cutoff, every row read tested against the window."""
    beats = (lambda a, b: (a < b).all()) if relation == "core" else (lambda a, b: (a <= b).all() and (a < b).any())
    window, cutoff, read, tests = [], np.inf, 0, 0
    for i in np.argsort(keys, kind="stable"):
        if keys[i] > cutoff:
            break
        read += 1
        tests += len(window)
        if any(beats(v[w], v[i]) for w in window):
            continue
        window = [w for w in window if not beats(v[i], v[w])] + [i]
        cutoff = min(cutoff, reach[i])
    return sorted(window), read, tests, cutoff


@settings(max_examples=80, deadline=None)
@given(points, st.sampled_from(["front", "core"]), st.integers(1, 3), st.integers(3, 40))
def test_counters_are_those_of_a_row_by_row_scan(v, relation, k, block):
    from paretofold.operators import kernel

    own, keys, reach = v[:, :k], v.min(axis=1), v[:, :k].max(axis=1)
    want = row_by_row(own, keys, reach, relation)
    size, kernel.BLOCK = kernel.BLOCK, block
    try:
        order = np.argsort(keys, kind="stable")
        scan, kept = Scan(k, relation), np.zeros(0, dtype=int)
        for at in range(0, len(v), 17):  # batches follow one another in key order
            part = order[at : at + 17]
            new, stay = scan.take(own[part], keys[part], reach[part])
            kept = np.concatenate((kept[stay], part[new]))
    finally:
        kernel.BLOCK = size
    assert (sorted(kept.tolist()), scan.rows_scanned, scan.window.tests, scan.cutoff) == want
