"""Operators for large-scale training-data preparation.

Nothing else in the library imports this subpackage; ``queries`` lists what it offers to the driver entry.
"""
