"""Graphs that arrive over time."""
