"""Operators that prepare training data: dedup, filters, formatting, packing, mixing, search.

Nothing else in the library imports this subpackage.
"""
