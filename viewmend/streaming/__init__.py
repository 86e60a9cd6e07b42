"""Streams of schema changes and of data deltas."""
