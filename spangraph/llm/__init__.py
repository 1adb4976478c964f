"""Training-data operators: deduplication, extraction, encoding, mixing, packing.

Self-contained: the rest of the library does not import this subpackage.
"""
