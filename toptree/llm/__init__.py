"""Training-data operators: scoring, search, formatting, packing, mixing, joins and filters.

Nothing else in the library imports this subpackage; it can be deleted and the rest still works.
"""
