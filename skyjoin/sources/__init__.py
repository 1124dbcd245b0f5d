"""Readers and writers of catalogs and pairs."""
