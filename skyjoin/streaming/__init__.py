"""Matching of streams, windows over them, and stateful registries."""
