"""Batch vector search and training-data operators as ordinary Spark DataFrame plans."""

__version__ = "0.1.0"
