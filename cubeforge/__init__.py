"""Spark-native cube-schema advisor and cube engine."""
