"""Spark-native detection of elements that are rare at every node but frequent in total."""
