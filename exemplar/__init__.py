"""Spark-native engine for transforming data by example."""
