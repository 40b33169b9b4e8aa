"""Plans of the path engine."""
