"""Structured Streaming operators on event arcs."""
