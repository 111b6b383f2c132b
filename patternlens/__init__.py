"""Spark-native engine for recurring usage patterns in a network of devices."""
