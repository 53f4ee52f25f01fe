"""Training-data operators: scanning, deduplication, scoring, mixing and archiving of text tables.

Nothing outside this subpackage imports it.
"""
