"""Structured Streaming upkeep of edges and categories."""
