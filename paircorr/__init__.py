"""Correlated-pair detection and training-data operators on Spark."""
