"""Thresholds, summaries and storage helpers without any plan of their own."""
