"""Continuous indexing and matching."""
