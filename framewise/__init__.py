"""Spark-native analytics for frame sequences: cuts, browsing trees, variance search."""
