"""Training-data operators: filtering, extraction, deduplication, tokenisation.

Nothing outside this subpackage imports it; it may be deleted as a whole.
"""
