"""A Spark-native engine for graph-neural-network layers over typed, multi-level neighbourhoods."""
