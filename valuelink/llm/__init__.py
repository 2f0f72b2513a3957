"""Training-data operators: packing, filtering, deduplication, archives, tokenization, scoring.

Nothing outside this folder imports it; ``queries.py`` holds the registered queries.
"""
