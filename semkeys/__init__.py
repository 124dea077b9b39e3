"""Spark-native entity matching with semantic keys."""
