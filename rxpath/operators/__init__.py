"""Operators of the path engine."""
