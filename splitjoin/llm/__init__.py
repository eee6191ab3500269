"""Training-data operators: mixing, deduplication, tokenizers, language and licence labels, search, scoring.

Nothing outside this subpackage imports it.
"""
