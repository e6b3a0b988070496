"""Ingest and storage of cubes."""
