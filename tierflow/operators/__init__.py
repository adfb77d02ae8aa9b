"""Operators of the split-route engine."""
