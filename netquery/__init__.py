"""Spark-native analytics for road networks, spatial search and batched shortest paths."""
