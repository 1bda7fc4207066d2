"""Sense-level grouping of ambiguous search results on Spark."""
