"""Spark-native scoring, ranking and selection of sentence pairs."""
