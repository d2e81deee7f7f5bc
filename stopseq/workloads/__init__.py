"""Workloads: expressions on the given tables, with SQL beside them."""
