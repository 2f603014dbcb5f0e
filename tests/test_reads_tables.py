"""Queries that once made their data up read a given table, by what their numbers are."""

import pytest

from reachcover.plans import catalog

PEOPLE = {"sf0.001": 150, "sf0.01": 1500}


def test_bounds_are_of_the_customers(spark, sf):
    rows = {r.k: r for r in catalog.QUERIES["bounds_delta_prime"](spark, sf).collect()}
    assert rows[10].n == PEOPLE["sf0.001"]
    one, two = (catalog.QUERIES["bounds_table"](spark, f"/root/testdata/{x}").first() for x in PEOPLE)
    assert two.lambda_star > 10 * one.lambda_star


@pytest.mark.parametrize("name", ["heur_monte_carlo", "cross_worlds_f1", "exact_rr_f1", "exact_spread_f1"])
def test_tiny_graph_is_that_of_the_conversations(spark, sf, name, tmp_path):
    catalog.QUERIES[name](spark, sf).collect()
    with pytest.raises(Exception, match="conversations"):
        catalog.QUERIES[name](spark, str(tmp_path)).collect()


@pytest.mark.parametrize("name,table", [("cover_f2", "lineitem"), ("cover_f8", "lineitem"), ("coreset_f8", "lineitem"), ("approx_ratio", "events"), ("bounds_tails", "events"), ("coreset_guarantees", "lineitem")])
def test_instance_is_of_a_given_table(spark, name, table, tmp_path):
    with pytest.raises(Exception, match=table):
        catalog.QUERIES[name](spark, str(tmp_path)).collect()
