"""Relational form of step queries, its SQL reader and its lowering to DataFrames."""
