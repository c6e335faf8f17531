"""A Spark-native engine for data-dependent traversal of partitioned space-time grids."""
