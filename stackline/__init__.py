"""Depth-first graph analytics on Spark: pop-interval sequences and what they are good for."""

__version__ = "0.1.0"
