"""A Spark-native tile-index engine for frame analytics."""
