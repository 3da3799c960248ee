"""Relational operators around skylines."""
