"""Asynchronous, point-in-time maintenance of join views on Spark."""
