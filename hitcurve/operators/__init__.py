"""Operators on request sequences."""
