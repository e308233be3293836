"""Spark-native clustering for an unknown number of clusters."""
