"""Spark-native iterative graph computation over sliced, stripped and diced edge tables."""
