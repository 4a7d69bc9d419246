"""Spark-native k-nearest-neighbour search with learned separating planes."""

__version__ = "0.1.0"
