"""A Spark-native master-data engine: bitemporal versions, conflict resolution and golden records."""
