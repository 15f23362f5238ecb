"""Spark-native sampling of long series for line charts."""
