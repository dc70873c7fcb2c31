"""Spark-native breadth-first search over very large undirected graphs."""
