"""Grouping of different names of the same thing, from assertions, on Spark."""
