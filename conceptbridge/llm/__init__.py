"""Training-data operators: dedup, extraction, search, language, tokens, mixing, packing.

Nothing outside this subpackage imports it; it can be deleted as a whole.
"""
