"""A Spark-native semantic corpus search engine."""
