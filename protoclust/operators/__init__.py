"""Clustering operators: kernels, epochs, statistics, merges, assignment, evaluation."""
