"""Training-data operators: formatting, tokens, cleaning and deduplication.

Nothing outside this subpackage imports it.
"""
