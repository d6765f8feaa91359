"""Spark-native mining of spatial neighbourhood patterns."""
