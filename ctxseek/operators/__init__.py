"""Building lists, ranking, relational surface."""
