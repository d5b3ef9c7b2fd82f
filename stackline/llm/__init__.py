"""Operators for building training data at scale; nothing else in the library imports this."""
