"""Document families over the given tables."""
