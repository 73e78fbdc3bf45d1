"""Whole fits: patch planning, sequential and parallel engines, workloads."""
