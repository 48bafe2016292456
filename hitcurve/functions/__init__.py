"""Expressions, estimators and formulas."""
