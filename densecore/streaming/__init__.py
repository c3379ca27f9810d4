"""Graphs that change as streams."""
