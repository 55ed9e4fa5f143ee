"""Columns: probabilities, similarities, ratios."""
