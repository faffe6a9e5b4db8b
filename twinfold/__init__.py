"""Spark-native engine for duplicate documents in large, changing collections."""

__version__ = "0.1.0"
