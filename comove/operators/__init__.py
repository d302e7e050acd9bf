"""Operators of the group engine."""
