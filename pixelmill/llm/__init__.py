"""Operators that prepare text and vectors for large training runs. Nothing else in the library imports this package."""
