"""A Spark-native engine for factorising very large, very sparse multi-way arrays."""
