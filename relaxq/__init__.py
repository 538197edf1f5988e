"""Relaxation of queries that come back empty: Pareto-minimal near answers on Spark."""
