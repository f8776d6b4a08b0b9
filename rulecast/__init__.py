"""A PySpark-native publish/subscribe rule filter over typed metadata."""
