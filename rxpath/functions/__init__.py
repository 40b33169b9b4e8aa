"""Functions of the path engine."""
