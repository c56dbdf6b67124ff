"""Spark-native analytics for offensive language in chat logs."""

__version__ = "0.1.0"
