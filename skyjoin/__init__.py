"""Spark-native cross-matching of sky catalogs."""
