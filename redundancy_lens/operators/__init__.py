"""Operators on relations, values, attributes and dependencies."""
