"""Training-data operators: archives, secrets, deduplication, packing, mixing, language, search, quality.

Nothing outside this subpackage imports it. ``queries.py`` binds each operator to the given tables.
"""
