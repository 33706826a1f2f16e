"""Spark-native analytics for heaviest butterflies on uncertain bipartite graphs."""
