"""Spark-native entity resolution: blocking, skew handling, matching and quality measures."""
