"""Spark-native engine for sentence corpora of minority languages."""

__version__ = "0.1.0"
