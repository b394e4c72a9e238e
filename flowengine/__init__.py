"""Spark-native, exact (unsampled) analysis of network-flow records."""
