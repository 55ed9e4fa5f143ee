"""Choices between plans, and cutting lineage."""
