"""Temporal values: units, packed sequences and the operations on them."""
