"""Spark-native key-phrase extraction, topic modelling and categorisation of free text."""

__version__ = "0.1.0"
