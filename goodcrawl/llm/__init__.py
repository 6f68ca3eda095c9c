"""Training-data operators: filtering, deduplication, mixing, packing and search over document tables.

Nothing outside this subpackage imports it. ``catalog`` registers the queries.
"""
