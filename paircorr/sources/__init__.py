"""Pair streams from tables, files and streams."""
