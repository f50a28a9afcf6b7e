"""Distances, joins, measures and workloads."""
