"""Spark-native compression, measurement and querying of sorted integer lists."""
