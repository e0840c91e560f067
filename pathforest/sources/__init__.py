"""Readers and writers of bodies, nodes and answers."""
