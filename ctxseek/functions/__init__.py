"""Patterns, scores and user functions."""
