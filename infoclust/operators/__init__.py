"""Operators on relations, summaries and clusterings."""
