"""Recursive queries over relations, evaluated as concurrent batches of joins on Spark."""
