"""Operators on market tables."""
