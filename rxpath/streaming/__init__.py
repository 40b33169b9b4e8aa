"""Streaming of the path engine."""
