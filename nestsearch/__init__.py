"""Ranked keyword search over nested, hyperlinked documents, Spark-native."""
