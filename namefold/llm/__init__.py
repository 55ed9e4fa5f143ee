"""Training-data operators: near duplicates, token counts, language, scoring, mixing, repeats, leaks, neighbours, archives.

Nothing outside this subpackage imports it.
"""
