"""Operators of the pattern engine."""
