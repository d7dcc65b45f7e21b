"""Operators on training text: tokenising, deduplication, filtering, scoring and packing.

Nothing outside this subpackage imports it.
"""
