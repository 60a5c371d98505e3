"""Spark-native mining of significant places from movement records."""
