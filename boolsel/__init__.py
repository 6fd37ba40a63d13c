"""Spark-native selectivity estimation for Boolean expressions over substring predicates."""

__version__ = "0.1.0"
