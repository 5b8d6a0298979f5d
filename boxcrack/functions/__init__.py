"""Predicates and measures of boxes as column expressions, and their SQL names."""
