"""Spark-native spatial scan engine: two-level sampling, region scans, significance."""
