"""Training-data operators: fingerprints, classifiers, privacy, packing, deduplication, extraction and fixity.

Nothing else in the library imports this subpackage.
"""
