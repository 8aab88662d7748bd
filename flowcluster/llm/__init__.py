"""Training-data operators: deduplication, filters, language, tokens, search and mixing.

Nothing else in the library imports this subpackage.
"""
