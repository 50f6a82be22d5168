"""Training-data operators: filters, scorers, deduplication, decontamination and mixing.

Nothing outside this subpackage imports it.
"""
