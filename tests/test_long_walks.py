"""Walks on graphs too large for a map of marks: the same sets, in time by the length of the walk. Intervals of the threshold model."""

import time

import numpy as np
import pytest

from reachcover.config import ImParams
from reachcover.functions.hashing import ONE
from reachcover.operators import rrset, weights
from reachcover.plans import maximize


def ring(n, degree=1):
    """Each node has the `degree` nodes before it as tails, with equal probabilities."""
    tails = (np.arange(n)[:, None] - np.arange(1, degree + 1)) % n
    return rrset.Csr(np.arange(n) * 7, np.arange(n + 1) * degree, np.sort(tails, axis=1).ravel().astype(np.int32), np.full(n, ONE // degree), True)


def plain(x):
    return {k: v.to_pylist() if k == "nodes" else v.tolist() for k, v in x.items()}


@pytest.mark.parametrize("live", [rrset.live_lt, rrset.live_ic, rrset.live_subset])
def test_same_sets_with_and_without_marks(live, monkeypatch):
    g, rr = ring(300, 4), np.arange(50, 250)
    root = rrset.roots(42, rr, g.n, "xx64")
    marked = rrset.walk(g, rr, root, live, 42, "xx64")
    monkeypatch.setattr(rrset, "MAP_CELLS", 0)
    assert plain(rrset.walk(g, rr, root, live, 42, "xx64")) == plain(marked)


def test_a_long_walk_takes_time_by_its_length(monkeypatch):
    g, rr = ring(2500), np.arange(200)  # 2,500 levels to the end, half a million visited nodes

    def seconds():
        t = time.process_time()
        got = rrset.walk(g, rr, rr, rrset.live_lt, 42, "xx64")
        return time.process_time() - t, len(got["nodes"].values)

    marked, size = seconds()
    monkeypatch.setattr(rrset, "MAP_CELLS", 0)
    kept, same = seconds()
    assert size == same == 500_000
    assert kept < 6 * marked


def test_visited_keys_are_those_of_a_python_set():
    rng = np.random.default_rng(5)
    start = np.unique(rng.integers(0, 1000, 100))
    have, table = set(start.tolist()), rrset.Visited(start)
    for top in (1000, 5000, 1 << 40, 5000, 40_000, 10):
        keys = np.unique(rng.integers(0, top, 4000))
        assert table.add(keys).tolist() == [k for k in keys.tolist() if k not in have]
        have |= set(keys.tolist())
    assert table.keys().tolist() == sorted(have) and 2 * len(have) <= len(table.table)
    assert not len(table.add(np.zeros(0, np.int64))) and not len(rrset.Visited(np.zeros(0, np.int64)).keys())


def test_intervals_work_the_weights_out_once(spark):
    edges = spark.createDataFrame([(a, b) for a in range(12) for b in range(a)], "src long, dst long")
    rows = spark.sparkContext.accumulator(0)

    def counted(batches):
        for b in batches:
            rows.add(b.num_rows)
            yield b

    weighted = weights.reciprocal_indegree(edges)
    weighted = weighted.mapInArrow(counted, weighted.schema)
    maximize.Collection(weighted, spark.range(12).toDF("node"), ImParams(k=2, epsilon=0.5, model="lt")).grow(50)
    assert rows.value == 66
    got = {(r.src, r.dst): (r.rank, r.lo48, r.hi48) for r in weights.lt_intervals(weighted).collect()}
    assert rows.value == 132
    assert got == {(a, b): (a - b - 1, (a - b - 1) * (ONE // (11 - b)), (a - b) * (ONE // (11 - b))) for a, b in got} and len(got) == 66
