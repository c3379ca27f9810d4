"""Readers of edge lists, and sinks for indexes and results."""
