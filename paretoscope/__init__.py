"""Parallel skyline (Pareto) queries on Spark, and operators for preparing training text."""
