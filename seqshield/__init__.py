"""Spark-native anonymization of multidimensional event sequences."""
