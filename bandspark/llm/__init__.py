"""Training-data operators: deduplication, filtering, formatting, packing and search.

Each module holds one operator with its own general interface, and the thin query
that applies it to a whole table.  Nothing outside this package imports it.
"""
