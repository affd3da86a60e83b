"""Streams over growing files."""
