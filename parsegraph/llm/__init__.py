"""Training-data operators: extraction, search, fixity, packing, decontamination, dedup, counting, secrets, quality.

Nothing else in the library imports this subpackage.
"""
