"""Training-data operators: packing, tokenising, media, deduplication, archives, search and classifiers.

Nothing else in the library imports this subpackage.
"""
