"""Prototype-based clustering of data too large to hold or to read twice, as Spark plans."""
