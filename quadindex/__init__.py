"""Spark-native engine for polygon quadtree decomposition, indexing and batched querying."""
