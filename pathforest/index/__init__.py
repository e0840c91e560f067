"""Positions of tree nodes and the sorted tag index."""
