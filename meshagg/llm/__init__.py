"""Training-data operators: near and exact deduplication, decontamination, scans, mixing, archives, token output.

Nothing else in the package imports this subpackage; it can be deleted as a whole.
"""
