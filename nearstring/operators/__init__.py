"""Joins, filters, baselines and clustering as DataFrame operators."""
