"""Spark-native repair of gaps in groups of related time series."""
