"""Sources of the path engine."""
