"""Scalar helpers and user-defined functions."""
