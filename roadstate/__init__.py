"""Spark-native engine for many sparse, coupled cost series on the edges of a network."""
