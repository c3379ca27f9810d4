"""Measures of time, size, change and cluster cost."""
