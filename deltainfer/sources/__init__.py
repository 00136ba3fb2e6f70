"""Graphs, their changes, and stored state."""
