"""The compressed graph is packed by the executors; the driver gets bytes, never rows."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from reachcover.operators import rrset, weights
from reachcover.plans import workloads


@pytest.fixture(scope="module")
def graph(spark, sf):
    return workloads.weighted_graph(spark, sf, "W2")


def test_graph_reaches_the_driver_packed(graph, monkeypatch):
    w, nodes = graph
    rows = sorted((r.dst, r.src, r.p48) for r in w.collect())
    monkeypatch.setattr(rrset, "PACK_EDGES", 100)  # several ranges
    monkeypatch.setattr(type(w), "toPandas", lambda self: pytest.fail("rows of the graph were collected"))
    g = rrset.to_csr(w, nodes)
    head = np.repeat(g.nodes, np.diff(g.ptr)).tolist()
    assert list(zip(head, g.nodes[g.src].tolist(), g.p48.tolist())) == rows
    assert g.by_head and g.src.dtype == np.int32 and len(g.p) == g.n


def test_edges_with_probabilities_of_their_own(graph):
    w, nodes = graph
    own = weights.lt_intervals(w.withColumn("p48", F.floor(F.col("p48") / (1 + F.col("src") % 3)).cast("long")))
    g = rrset.to_csr(own, nodes)
    rows = sorted((r.dst, r.src, r.p48, r.hi48) for r in own.collect())
    assert not g.by_head and list(zip(g.p48.tolist(), g.hi48.tolist())) == [r[2:] for r in rows]
    # 4 bytes an edge would pass this limit, 12 do not
    with pytest.raises(rrset.TooLarge):
        rrset.to_csr(own, nodes, limit=8 * len(rows))
    assert rrset.to_csr(w, nodes, limit=8 * len(rows) + 8 * g.n).by_head


def test_division_finds_the_edge_that_bisection_finds(graph):
    w, nodes = graph
    g = rrset.to_csr(weights.lt_intervals(w), nodes)
    plain = rrset.Csr(g.nodes, g.ptr, g.src, g.p48)
    rr, v = np.arange(4000), np.arange(4000) % g.n
    for a, b in zip(rrset.live_lt(g, rr, v, 42, "xx64"), rrset.live_lt(plain, rr, v, 42, "xx64")):
        assert np.array_equal(a, b)
