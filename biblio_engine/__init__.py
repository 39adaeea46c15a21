"""Spark-native engine that finds and repairs identity errors in citation collections."""
