"""Spark-native, index-driven sampling of very large tables."""

__version__ = "0.1.0"
