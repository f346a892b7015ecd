"""Training-data operators: extraction, quality, language, deduplication, sharding, tokens, toxicity.

Nothing else in the library imports this subpackage.
"""
