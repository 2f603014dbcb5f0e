"""A part's greedy on rows: the same sets as with lazy buckets, without Python objects for the rows."""

import tracemalloc

import numpy as np
import pytest
from pyspark.sql import functions as F

from reachcover.operators import coresets
from reachcover.operators import coverage as C


@pytest.mark.parametrize("seed", range(20))
def test_same_sets_as_lazy_buckets(seed):
    rng = np.random.default_rng(seed)
    rows = np.unique(np.stack([rng.integers(-15, 15, 200), rng.integers(0, 40 + 20 * (seed % 3), 200)], axis=1), axis=0)
    rows = rows[rng.permutation(len(rows))]
    ids, sets = C.coded(rows[:, 0])
    for k, tau in ((50, 0), (3, 0), (50, 3)):
        want = C.local_greedy({s: rows[rows[:, 0] == s, 1].tolist() for s in ids.tolist()}, k, tau)
        assert [(int(ids[n]), g) for n, g in C.row_greedy(sets, C.coded(rows[:, 1])[1], k, tau)] == want


def test_no_rows():
    none = np.zeros(0, np.int64)
    assert C.row_greedy(C.coded(none)[1], C.coded(none)[1], 3) == []


def test_bytes_a_row():
    n = 400_000
    sets, elems = np.arange(n) // 40, (np.arange(n) * 7919) % 20_000
    tracemalloc.start()
    C.row_greedy(C.coded(sets)[1], C.coded(elems)[1], 4)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 60 * n


def test_parts_are_picked_without_python_rows(spark, monkeypatch):
    member = spark.range(600).select((F.col("id") % 12).alias("set_id"), F.pmod(F.xxhash64("id"), F.lit(90)).alias("elem_id")).distinct()
    monkeypatch.setattr(C, "local_greedy", None)
    plan = coresets.local_picks(coresets.partition_sets(member, 4), 3)
    assert "FlatMapGroupsInArrow" in plan._jdf.queryExecution().optimizedPlan().toString()
    got = {(r.part, r.step): (r.node, r.gain) for r in plan.collect()}
    monkeypatch.undo()
    rows = member.collect()
    for part in range(4):
        sets = {s: [r.elem_id for r in rows if r.set_id == s] for s in range(12) if s % 4 == part}
        for i, want in enumerate(C.local_greedy(sets, 3)):
            assert got[part, i + 1] == want
