"""A Spark-native engine for recursively defined relations."""
