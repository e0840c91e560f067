"""Scalar, aggregate and table functions on bodies, nodes and paths."""
