"""A Spark-native pyramid of per-cell statistics for region queries and spatial clustering."""
