"""Choices made from counts before a plan is built."""

from __future__ import annotations

BRUTE_FORCE_PAIRS = 50_000_000
BROADCAST_ROWS = 100_000


def search(n_queries: int, n_points: int) -> str:
    """Comparison with all points while the pairs are few, the forest beyond."""
    return "exact" if n_queries * n_points <= BRUTE_FORCE_PAIRS else "forest"


def merge(largest_group: int, limit: int) -> str:
    """Union-find in one place for bounded groups, contraction over the cluster beyond."""
    return "local" if largest_group <= limit else "contraction"
