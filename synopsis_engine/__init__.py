"""Windowed synopses on Spark: declared as mergeable cell aggregates, planned from their traits."""
