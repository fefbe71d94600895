"""Spark-native corpus preparation and contamination analysis."""
