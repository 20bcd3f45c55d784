"""Workloads on the given tables, their oracles, costs and experiments."""
