"""Chunk planning, measures, and the registered queries with their SQL."""
