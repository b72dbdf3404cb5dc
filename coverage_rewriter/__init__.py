"""Coverage-repair query rewriting on Spark."""
