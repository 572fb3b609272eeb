"""Keyword clusters over time intervals and their most persistent stories, on Spark."""
