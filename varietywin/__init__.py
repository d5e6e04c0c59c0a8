"""Spark-first search for fixed-size windows over categorised points."""
