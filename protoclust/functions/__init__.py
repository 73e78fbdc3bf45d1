"""Column expressions: distances, ranks, rank weights, objectives."""
