"""Spark-native storage and analysis of adaptively refined trees on a space-filling curve."""
