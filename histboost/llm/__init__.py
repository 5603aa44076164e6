"""Operators of a training-data pipeline: near-duplicates, search, mixing, filters, counts, packing.

Nothing else in the library imports this subpackage.  Each module holds one operator with a general
interface; ``catalogue`` holds the driver queries (``opN_<name>``) and the SQL they are checked against.
"""
