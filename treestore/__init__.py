"""Spark-native engine for compressed, indexed markup trees."""
