"""A Spark-native engine for graph patterns over triples kept as a sparse, index-free tensor."""
