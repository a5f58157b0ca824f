"""Training-data operators: filters, tokenizers, near-duplicate removal, search and packing.

Nothing else in the package imports this subpackage.
"""
