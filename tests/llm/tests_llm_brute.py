"""Brute-force references that several test modules share."""

from test_near_duplicates import brute_groups
from test_text_operators import brute_rules, brute_runs

__all__ = ["brute_groups", "brute_rules", "brute_runs"]
