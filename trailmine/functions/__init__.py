"""Column functions: distances and cells, keyword masks, tokens."""
