"""Workload estimates, task decomposition, routing and the passes of a match."""
