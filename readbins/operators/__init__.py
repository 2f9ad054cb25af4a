"""Operators on arrays of (group, candidate, payload) rows."""
