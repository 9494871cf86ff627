"""Training-data operators: filters, deduplication, packing, tokens, classifiers.

Nothing outside this subpackage imports it.  `entries` lists the queries.
"""
