"""Training-data operators: dedup, secrets, tokens, quality, URLs, packing, languages, sharding.

Nothing else in the package imports this subpackage.
"""
