"""Spark-native preparation of SQL results as learner input."""
