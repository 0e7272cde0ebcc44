"""Ranking of the answers of selection queries, on Spark."""
