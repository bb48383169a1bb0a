"""Boosted trees that can forget, learned and unlearned with Spark DataFrames."""
