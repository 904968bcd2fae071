"""Sorted vertical groups and one-shuffle multi-way joins on PySpark."""
