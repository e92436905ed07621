"""Spark-native analytics over streams of spatial property graphs."""
