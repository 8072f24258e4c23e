"""Obscura: sanitising text by generalisation on Apache Spark."""
