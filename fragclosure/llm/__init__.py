"""Training-data operators: packing, tokenising, near-duplicates, filters and scoring.

Nothing outside this subpackage imports it; ``queries.py`` holds the registered queries.
"""
