"""Spark-native extraction of plain text from time-ordered streams of web pages."""
