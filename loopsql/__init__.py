"""Iterative SQL on Spark: invariant views, incremental loops, and their measures."""
