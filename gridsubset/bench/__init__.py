"""Workloads, measures and the queries that run them."""
