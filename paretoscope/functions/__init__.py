"""Geometry and pruning power."""
