"""Relational operators around the loops."""
from .relational import as_of_join, range_join, top_per_group

__all__ = ["as_of_join", "range_join", "top_per_group"]
