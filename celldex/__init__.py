"""A PySpark-native engine for points: cell directories over space-partitioning trees."""
