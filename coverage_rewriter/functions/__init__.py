"""Column functions: axis values, entry indexes, packed cells, distances."""
