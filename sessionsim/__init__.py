"""Spark-native engine for incremental top-k similarity search over analysis sessions."""
