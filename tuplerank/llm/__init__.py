"""Training-data operators: language id, token counts, cleaning, dedup, packing,
tokenising, archives, exact search and licence scans.

Nothing else in the library imports this subpackage; it can be deleted without
breaking the rest.
"""
