"""Assertions that arrive continuously."""
