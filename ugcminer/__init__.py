"""Spark-native engine that finds, extracts and schedules user-comment sections of web pages."""

__version__ = "0.1.0"
