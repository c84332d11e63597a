"""Superstep loops, staging and recovery."""
