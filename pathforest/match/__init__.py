"""Matchers: automaton, focused, one query at a time, and forms without Python."""
