"""The contact graph moves events, not pairs of events."""

import datetime as dt

import numpy as np
import pytest

from reachcover.sources import graphs


def plain(rows):
    return {(a, b) for a, t in rows for b, u in rows if t is not None and u is not None and None not in (a, b) and a != b and dt.timedelta() < u - t <= dt.timedelta(minutes=10)}


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    """Few users with many events: some share their time, some lie at the very end of the interval, a user has half of all."""
    rng, start = np.random.default_rng(7), dt.datetime(2024, 1, 1)
    rows = [(int(u) if rng.random() < 0.5 else 3, start + dt.timedelta(minutes=int(m) // 2)) for u, m in zip(rng.integers(0, 40, 600), rng.integers(0, 900, 600))]
    rows += [(100, start), (101, start + dt.timedelta(minutes=10)), (102, start + dt.timedelta(minutes=10, microseconds=1)), (None, start), (103, None)]
    path = str(tmp_path_factory.mktemp("contacts"))
    spark.createDataFrame([(i, u, t) for i, (u, t) in enumerate(rows)], "event_id long, user_id long, ts timestamp").write.parquet(f"{path}/events.parquet")
    return path, rows


@pytest.mark.parametrize("plan", ["blocks", "pairs"])
def test_plans_give_each_edge_once(spark, folder, plan, monkeypatch):
    monkeypatch.setattr(graphs, "CONTACT_ITEMS", 50)
    path, rows = folder
    got = [tuple(r) for r in graphs.session_graph(spark, path, plan=plan, rows_per_block=150).collect()]
    assert len(got) == len(set(got)) and set(got) == plain([(u, t) for u, t in rows])


def test_few_cells_and_rows_at_once(monkeypatch):
    rng = np.random.default_rng(1)
    src, dst, at, later = (rng.integers(0, most, 300) for most in (20, 20, 5000, 5000))
    want = {(a, b) for a, t in zip(src.tolist(), at.tolist()) for b, u in zip(dst.tolist(), later.tolist()) if a != b and 0 < u - t <= 90}
    for name, most in (("CONTACT_ITEMS", 1), ("CONTACT_CELLS", 45), ("CONTACT_ROWS", 7)):
        monkeypatch.setattr(graphs, name, most)
        got = [(a, b) for x in graphs.met(src, at, dst, later, 90) for a, b in zip(*(c.to_pylist() for c in x.columns))]
        assert len(got) == len(set(got)) and set(got) == want


def test_many_contacts_are_not_dealt_out_as_pairs(spark, folder):
    path, rows = folder
    plan = graphs.graph(spark, path, "W5")._jdf.queryExecution().optimizedPlan().toString()
    assert "Join" not in plan and "FlatMapGroupsInArrow" in plan


def test_no_events(spark, folder, tmp_path):
    spark.read.parquet(f"{folder[0]}/events.parquet").where("false").write.parquet(f"{tmp_path}/events.parquet")
    assert graphs.session_graph(spark, str(tmp_path), plan="blocks").count() == 0 == graphs.graph(spark, str(tmp_path), "W5").count()
