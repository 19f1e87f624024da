"""Training-data operators: scans, deduplication, scoring, token output.

Nothing else in the library imports this subpackage.
"""
