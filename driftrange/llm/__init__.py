"""Training-data operators on DataFrames: search, quality, packing, deduplication, tokens, language models.

Nothing else in the library imports this subpackage. Every operator lives in its own module and keeps a
general interface; ``queries`` derives the digest columns from them.
"""
