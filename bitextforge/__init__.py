"""Spark-native preparation of training data for translation out of a low-resource, suffix-rich language."""
