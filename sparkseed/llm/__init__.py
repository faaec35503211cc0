"""Training-data operators: text extraction, dedup, quality, tokens, media, packing, language, PII.

Nothing else in the package imports this one; it can be removed as a whole.
"""
