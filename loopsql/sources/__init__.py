"""Readers and writers of graphs, points and loop tables."""
