"""Matching operators: replication, the single join, its variants and the baselines."""
