"""Accuracy, ranking, clustering and cost measures."""
