"""Logical rewrites and mode choice."""
