"""Query model, candidate grid, searches and measures."""
