"""Aggregates maintained over streams."""
