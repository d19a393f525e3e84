"""A Spark-native engine for entity resolution with distance rules."""
