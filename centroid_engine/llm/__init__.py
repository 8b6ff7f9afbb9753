"""Training-data operators: filters, deduplication, decontamination, mixing and text extraction.

Nothing else in the library imports this subpackage.
"""
