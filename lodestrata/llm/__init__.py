"""Training-data operators: dedup, decontamination, scoring, packing, archives and token files.

Nothing else in the library imports this subpackage; it can be deleted as a whole.
"""
