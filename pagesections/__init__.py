"""Spark-native learning of section and record extraction from search result pages."""
