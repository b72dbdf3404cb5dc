"""Relational operators around the methods, as registered queries."""
