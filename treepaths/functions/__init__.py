"""Part of the path engine."""
