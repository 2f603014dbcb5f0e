"""Influence maximisation and greedy maximum coverage on Spark DataFrames."""
