"""Operators for preparing training data at scale; nothing else in the library imports this package."""
