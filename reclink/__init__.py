"""Spark-native probabilistic record linkage with privacy-preserving filters."""
