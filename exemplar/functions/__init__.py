"""Spark-native building blocks of the engine."""
