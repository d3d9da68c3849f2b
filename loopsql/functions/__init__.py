"""Vector functions and registries for user functions."""
