"""Ways of executing a search."""
