"""Relational operators: scored relations, banded joins, baselines, ranking, as-of lookups, measures."""
