"""Operators over assertions: index, pairs, scores, clusters, filters, measures."""
