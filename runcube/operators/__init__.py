"""Transposition, aggregation, search and algebra on stored cubes."""
