"""Operators around the matchers: prefix sums, structural joins, aggregates."""
