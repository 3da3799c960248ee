"""Partitioning, placement and the two-phase plan."""
