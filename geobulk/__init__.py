"""Spark-native spatial bulk loading and raster quality engine."""
