"""A Spark-native engine for spatio-temporal data: layered indexes, exact range queries and joins."""
