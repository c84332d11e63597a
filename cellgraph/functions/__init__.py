"""Scalar, table and grouped functions."""
