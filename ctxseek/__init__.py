"""A search engine for typed things by their textual surroundings, on Spark."""
