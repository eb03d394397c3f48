"""Operators for training corpora. Nothing else in the library imports this package."""
