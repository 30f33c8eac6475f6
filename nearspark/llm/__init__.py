"""Training-data operators: deduplication, language, tokens, pages, packing, decontamination, quality, search, secrets.

Nothing else in the library imports this subpackage; ``queries.py`` registers its queries.
"""
