"""Spark-native engine that plans, judges and stops the retrieval of data behind query forms."""
