"""Spark-native approximate sub-sequence retrieval over large collections of symbol sequences."""
