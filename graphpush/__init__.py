"""Spark-native engine for batched personalized PageRank on partitioned graphs."""
