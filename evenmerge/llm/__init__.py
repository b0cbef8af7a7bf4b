"""Training-data operators (near-duplicates, joins, filters, mixing, scoring).

Nothing outside this subpackage imports it.
"""
