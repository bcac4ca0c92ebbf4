"""Density-adaptive products of relational matrices on Spark."""
