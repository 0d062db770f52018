"""Training-data operators: deduplication, decontamination, redaction, scoring, search and packing.

Nothing else in the library imports this subpackage.
"""
