"""Streams of change requests."""
